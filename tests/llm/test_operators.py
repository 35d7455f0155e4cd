import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
from sparseanon import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from sparseanon.llm import (
    host_quality, language_id, license_scan, line_dedup, packing, queries, segments, shingle_join, source_mixing, syncmers, token_counts, toxicity,
)
from sparseanon.llm.words import Pieces, sentence_pieces

PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
RANKS, JSON = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.path("byte_bpe_50k.json")


def text_of(rng, n, words=60):
    return " ".join(f"t{rng.randrange(words)}" for _ in range(n))


# ---- odd rows: every operator gives each row a defined result


def test_odd_rows(spark, docs_of, odd_rows):
    docs = docs_of(odd_rows).withColumn("score", F.lit("clash")).withColumn("slot", F.lit(1)).withColumn("n_removed", F.lit("x"))
    labels = spark.createDataFrame([(4, 1), (5, 0), (6, 0), (None, 1), (7, None)], "doc_id long, toxic int")
    n = len(odd_rows)
    assert line_dedup.without_boilerplate(docs).count() == n
    assert sorted(r["position"] for r in source_mixing.mixed(docs).collect()) == list(range(n))
    assert token_counts.token_counts(docs, PIECES).count() == n
    tox = toxicity.toxicity_scores(docs, labels).collect()
    assert len(tox) == n and all(0 <= r["score"] <= 1 for r in tox)
    assert license_scan.scan(docs).count() == n
    prints = syncmers.fingerprints(docs).collect()
    assert len(prints) == n and len({r["fingerprint"] for r in prints if r["doc_id"] == 4}) == 1
    assert host_quality.judged(docs).count() == n
    near = shingle_join.near_duplicates(docs).collect()
    assert len(near) == n and all(r["component_id"] == r["doc_id"] for r in near)
    packed = packing.packed_documents(docs, RANKS, JSON).collect()
    assert {r["doc_id"] for r in packed} == {r[0] for r in odd_rows}
    lang = {r["doc_id"]: r["lang_pred"] for r in language_id.predicted_languages(docs, PIECES).collect()}
    assert lang[1] == lang[2] == lang[3] == "und" and lang[4] != "und"


def test_empty_table(spark, docs_of):
    docs = docs_of([])
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    for out in (
        line_dedup.without_boilerplate(docs), source_mixing.mixed(docs), token_counts.token_counts(docs, PIECES), toxicity.toxicity_scores(docs, labels),
        license_scan.scan(docs), syncmers.fingerprints(docs), host_quality.judged(docs), shingle_join.near_duplicates(docs),
        packing.packed_documents(docs, RANKS, JSON), language_id.predicted_languages(docs, PIECES),
    ):
        assert out.count() == 0


# ---- line dedup


def test_lines_around_the_threshold(docs_of):
    line, rare, short, passage = "this line stands on many sites", "this line stands on too few sites", "menu", " ".join(f"w{k}" for k in range(50))
    rows = [(i, f"own {i}\n{line}\n{rare if i < 4 else 'x'}\n{short}\n{passage if i < 2 else 'y'}", "en", f"s{i}") for i in range(5)]
    rows += [(10 + i, f"{short}\nown {10 + i}\nnav", "en", f"s{10 + i}") for i in range(5)]
    got = {r["doc_id"]: r["text"].split("\n") for r in line_dedup.without_boilerplate(docs_of(rows)).collect()}
    assert line in got[0] and all(line not in got[i] for i in range(1, 5))
    assert all(rare in got[i] for i in range(4))
    assert short in got[0] and all(short not in x for i, x in got.items() if i)  # ten sites
    assert all("nav" in got[10 + i] for i in range(5))  # short, on five
    assert passage in got[0] and passage not in got[1]


# ---- mixing


@pytest.mark.parametrize("seed", range(5))
def test_interleaving_stays_within_a_block(seed):
    rng = random.Random(seed)
    blocks = {f"s{i}": rng.randint(1, 40) for i in range(6)}
    weights = {s: rng.randint(1, 50) for s in blocks}
    order = list(source_mixing.interleaved(blocks, weights))
    assert collections.Counter(s for s, _ in order) == blocks
    for s in blocks:
        assert [b for t, b in order if t == s] == list(range(blocks[s]))
    left, start = dict(blocks), 0
    while start < len(order):  # until a source runs out, each is less than a block from its share
        total = sum(weights[s] for s in left)
        placed = dict.fromkeys(left, 0)
        for k, (s, _) in enumerate(order[start:], 1):
            placed[s] += 1
            assert all(abs(placed[x] * total - k * weights[x]) < total for x in left)
            if placed[s] == left[s]:
                break
        start += k
        left = {x: n - placed[x] for x, n in left.items() if n > placed[x]}


def test_mixed_is_a_permutation(docs_of):
    rows = [(i, "t", "en", "hot" if i % 3 else f"s{i % 7}") for i in range(3000)]
    got = source_mixing.mixed(docs_of(rows), block_docs=16).collect()
    assert sorted(r["position"] for r in got) == list(range(3000))
    assert sorted(r["doc_id"] for r in got) == list(range(3000))


# ---- token counts


def best_cut(word, pieces, score):
    s = b" " + word
    best = [(0.0, 0)] + [(-math.inf, 0)] * len(s)
    for j in range(1, len(s) + 1):
        for i in range(j):
            k = pieces.get(s[i:j])
            if k is not None:
                v, n = best[i][0] + score[k], best[i][1] + 1
                if v > best[j][0] + 1e-9 or (v > best[j][0] - 1e-9 and n < best[j][1]):
                    best[j] = (v, n)
    return best[-1]


def test_token_counts_equal_plain_dynamic_programming(docs_of):
    tool = Pieces(sentence_pieces(PIECES))
    pieces = {p: i for i, p in enumerate(tool.pieces)}
    score = token_counts.log_ranks(len(tool.pieces))
    rows = [(0, "the then thermal thermometer the", "en", "a"), (1, "größe naïve 中文 zzzqqq  the\nend", "de", "a"), (2, "", "en", "a"), (3, "abcde中" * 70, "en", "a")]
    got = {r["doc_id"]: r for r in token_counts.token_counts(docs_of(rows), PIECES).collect()}
    for i, t, _, _ in rows:
        want = [best_cut(w, pieces, score) for w in re.findall(rb"[^ \t\n\v\f\r]+", t.encode())]
        assert got[i]["n_tokens"] == sum(n for _, n in want) and got[i]["n_pretokens"] == len(want)
        assert abs(got[i]["log_prob"] - sum(v for v, _ in want)) < 0.01


# ---- toxicity


def test_toxicity_learns_and_holds_out(spark, docs_of):
    rng = random.Random(1)
    rows, labels = [], []
    for i in range(600):
        bad = rng.random() < 0.2
        words = [f"{rng.choice('bcdfgh')}{rng.choice('aeiou')}{rng.choice('lmnrst')}{rng.choice('aeiou')}" for _ in range(60)]
        if bad:
            words[rng.randrange(60)] = "zzyxx"
        rows.append((i, " ".join(words), "en", "a"))
        labels.append((i, int(bad)))
    got = toxicity.toxicity_scores(docs_of(rows), spark.createDataFrame(labels, "doc_id long, toxic int")).collect()
    truth = dict(labels)
    held = [r for r in got if r["held_out"]]
    assert {r["doc_id"] for r in held} == {i for i in range(600) if zlib.crc32(str(i).encode()) % 4 == 2}
    assert sum(r["predicted"] == truth[r["doc_id"]] for r in held) >= 0.97 * len(held)


def test_toxicity_equals_brute_force(spark, docs_of, monkeypatch):
    """Features, ratios and scores by their definitions, over strings."""
    rng = random.Random(2)
    rows, truth = [], {}
    for i in range(300):
        truth[i] = int(rng.random() < 0.3)
        words = [rng.choice(["größe", "haus", "Baum", "weg", "中文", "tag"]) for _ in range(12)]
        words[3] = rng.choice(["mist", "übel"]) if truth[i] and rng.random() < 0.9 else "gut"
        rows.append((i, " ".join(words) + rng.choice(["", "!", "  2x"]), "de", "a"))
    rows += [(300, None, "de", "a"), (301, "", "de", "a")]
    made = {}
    plain_learn = toxicity.learn
    monkeypatch.setattr(toxicity, "learn", lambda labelled: made.setdefault("model", plain_learn(labelled)))
    got = {r["doc_id"]: r for r in toxicity.toxicity_scores(docs_of(rows), spark.createDataFrame(list(truth.items()), "doc_id long, toxic int")).collect()}
    code, weight, bias = made["model"]

    def grams(t):
        folded = "".join(c if "a" <= c <= "z" or ord(c) > 127 else " " for c in (t or "").lower())
        return {folded[i : i + n] for n in toxicity.GRAMS for i in range(len(folded) - n + 1)}

    def code_of(g):
        x = 0
        for c in g:
            x = (x * 0x9E3779B97F4A7C15 + ord(c)) % (1 << 64)
        x = np.array([(x + len(g) * 0xD6E8FEB86659FD93) % (1 << 64)], np.uint64)
        return int(toxicity.bytescan.mix64(x)[0] >> np.uint64(64 - toxicity.BITS))

    learning = [r for r in rows if r[0] in truth and zlib.crc32(str(r[0]).encode()) % 4 != 2]
    n = collections.Counter(truth[r[0]] for r in learning)
    held = {k: collections.Counter(g for r in learning if truth[r[0]] == k for g in {code_of(g) for g in grams(r[1])}) for k in (0, 1)}
    want = set()
    for g in {*held[0], *held[1]}:
        p = [(held[k][g] + 0.5) / (n[k] + 1.0) for k in (0, 1)]
        pooled = (held[0][g] + held[1][g] + 1.0) / (n[0] + n[1] + 2.0)
        if abs(p[1] - p[0]) / math.sqrt(pooled * (1 - pooled) * (1 / n[0] + 1 / n[1])) >= toxicity.LEAST_Z:
            want.add(g)
    assert set(code.tolist()) == want and want
    value = dict(zip(code.tolist(), weight.tolist(), strict=True))
    for i, t, _, _ in rows:
        margin = bias + sum(value.get(g, 0.0) for g in {code_of(g) for g in grams(t)})
        assert abs(got[i]["score"] - 1 / (1 + math.exp(-margin))) < 1e-5, i


# ---- licenses


def base_places(text):
    lowered = text.translate({c: c + 32 for c in range(65, 91)})
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lowered)
    out = []
    for phrase, label in license_scan.BASE_PHRASES.items():
        p = phrase.split()
        out += [(i, label) for i in range(len(words) - len(p) + 1) if words[i : i + len(p)] == p]
    return len(words), sorted(out)


def test_license_base_equals_brute_force(spark, tiny, docs_of):
    rows = [
        (1, "Under the MIT License; under the mit license. CC-BY-NC cc by nc cc by nc", "en", "a"),
        (2, "Apache License, Version 2.0", "en", "a"),
        (3, "sunder the mit licenses", "en", "a"),
    ]
    docs = docs_of(rows).unionByName(queries.documents(spark, tiny).select("doc_id", "text", "lang", "source", "n_chars"))
    texts = [(r["doc_id"], r["text"]) for r in docs.collect()]
    got = collections.Counter((r["doc_id"], r["n_words"], tuple(sorted((b["w0"], b["label"]) for b in r["base"]))) for r in license_scan.scan(docs).collect())
    want = collections.Counter()
    for i, t in texts:
        n, places = base_places(t)
        want[(i, n, tuple(places))] += 1
    assert got == want


def test_license_suppression(docs_of):
    rows = [(1, "GNU General Public License version 3 or any later version", "en", "a"), (2, "see CC BY-NC-SA 4.0 for terms", "en", "a"), (3, "nothing here", "en", "a")]
    got = {r["doc_id"]: [f["label"] for f in r["found"]] for r in license_scan.scan(docs_of(rows)).collect()}
    assert got[1] == ["gpl-3.0-or-later"] and got[2] == ["cc-by-nc-sa-4.0"] and got[3] == []
    assert len(license_scan.signature_rules()) > 250


# ---- fingerprints


def test_edited_texts_and_next_documents(spark, tiny):
    docs = queries.documents(spark, tiny)
    rows = sorted((r["doc_id"], r["text"] or "") for r in docs.collect())
    got = {r["doc_id"]: r for r in syncmers.fingerprints(docs).collect()}
    for k, (i, t) in enumerate(rows):
        following = rows[(k + 1) % len(rows)][1]
        half = len(t) // 2
        changed = t[: len(t) - half] + following[:half]
        assert got[i]["n_chars"] == len(t)
        assert got[i]["edited_sha256"] == hashlib.sha256(changed.encode()).hexdigest()
    assert np.mean([r["near_edited"] for r in got.values()]) > 0.3 > np.mean([r["near_next"] for r in got.values()])
    by_text = collections.defaultdict(set)
    for i, t in rows:
        by_text[t].add(got[i]["fingerprint"])
    assert all(len(x) == 1 for x in by_text.values())


def test_syncmers_are_context_free(spark, docs_of):
    rng = random.Random(3)
    middle, head = text_of(rng, 60), text_of(rng, 10)
    other = text_of(rng, 23)
    rows = [(1, f"{head} {middle} {text_of(rng, 9)}", "en", "a"), (2, f"{other} {middle}", "en", "a")]
    at = {(r["doc_id"], r["at"]): r["hash"] for r in syncmers.anchors(docs_of(rows)).collect()}
    inside = range(len(middle) - syncmers.K)
    one = {k - len(head) - 1: h for (i, k), h in at.items() if i == 1 and k - len(head) - 1 in inside}
    two = {k - len(other) - 1: h for (i, k), h in at.items() if i == 2 and k - len(other) - 1 in inside}
    assert one == two and one
    a = syncmers.anchors(docs_of(rows[:1]))
    runs = syncmers.matched_runs(a, syncmers.anchors(docs_of(rows[1:]))).orderBy(F.desc("n")).first()
    assert runs["shift"] == len(other) - len(head)


def hashed(spark, strings):
    """Spark's hash of the bytes that stand for strings of code points, four each."""
    rows = spark.createDataFrame([(i, bytearray(x.encode("utf-32-be"))) for i, x in enumerate(strings)], "i int, x binary")
    return [r["h"] for r in rows.select("i", F.xxhash64("x").alias("h")).orderBy("i").collect()]


def plain_numbers(spark, text):
    """The fingerprint by its definition, a k-mer at a time."""
    low = text.translate({c: c + 32 for c in range(65, 91)})
    n = len(low)
    inner = hashed(spark, [low[i : i + syncmers.S] for i in range(n - syncmers.S + 1)]) if n >= syncmers.S else []
    at = []
    for i in range(n - syncmers.K + 1):
        w = inner[i : i + syncmers.INNER]
        if min(w) in (w[0], w[-1]):
            at.append(i)
    if not at:
        if not text:
            return ""
        h = spark.createDataFrame([(low,)], "x string").select(F.xxhash64("x")).first()[0]
        return f"{(h % (1 << 64)) >> 32:08X}"
    kmers = hashed(spark, [low[i : i + syncmers.K] for i in at])
    gaps = [*(y - x for x, y in zip(at, at[1:])), 0]
    pairs = spark.createDataFrame([(k, h, g) for k, (h, g) in enumerate(zip(kmers, gaps, strict=True))], "k int, h long, g int")
    return "".join(f"{(r[0] % (1 << 64)) >> 32:08X}" for r in pairs.orderBy("k").select(F.xxhash64("h", "g")).collect())


def alike(a, b):
    x, y = ({t[i : i + 8] for i in range(0, len(t), 8)} for t in (a, b))
    return len(x & y) / len(x | y) if x | y else 1.0


def test_fingerprints_equal_brute_force(spark, docs_of, monkeypatch):
    rng = random.Random(5)
    texts = [text_of(rng, n) for n in (60, 3, 1, 8, 25)] + ["", None, " \n\t ", "中文字符😀" * 30, "Aa" * 40, "x", "word one two three four five"]
    texts += [texts[0], texts[0][:150] + "!" + texts[0][150:]]
    rows = [(i, t, "en", "a") for i, t in enumerate(texts)]
    whole = {r["doc_id"]: r for r in syncmers.fingerprints(docs_of(rows)).collect()}
    monkeypatch.setattr(syncmers, "BLOCK", 40)  # long texts in blocks give the same
    got = {r["doc_id"]: r for r in syncmers.fingerprints(docs_of(rows)).collect()}
    assert got == whole
    prints = [plain_numbers(spark, t or "") for t in texts]
    for i, t in enumerate(texts):
        t, following = t or "", texts[(i + 1) % len(texts)] or ""
        half = len(t) // 2
        changed = plain_numbers(spark, t[: len(t) - half] + following[:half])
        r = got[i]
        assert (r["fingerprint"], r["edited_fingerprint"]) == (prints[i], changed), i
        assert abs(r["near_edited"] - alike(prints[i], changed)) < 1e-9 and abs(r["near_next"] - alike(prints[i], prints[(i + 1) % len(texts)])) < 1e-9
    assert prints[11] != "" and got[10]["near_next"] == 0.0 and got[5]["near_next"] == 1.0  # two empty texts


def test_next_rows_with_equal_and_null_ids(spark, docs_of, monkeypatch):
    monkeypatch.setattr(syncmers, "BUCKET_BYTES", 64)
    rows = [(None, f"null {i}", "en", "a") for i in range(60)] + [(7, f"seven {i % 50}", "en", "a") for i in range(80)] + [(100 + i, f"t {i}", "en", "a") for i in range(60)]
    got = syncmers.next_rows(docs_of(rows), lambda text: syncmers.anchors_of(syncmers.code_points(text))).collect()
    assert collections.Counter((r["doc_id"], r["text"]) for r in got) == collections.Counter((r[0], r[1]) for r in rows)
    ordered = docs_of(rows).select(F.col("doc_id"), "text", F.shiftrightunsigned(F.xxhash64("text"), 1).alias("h")).orderBy(F.col("doc_id").asc_nulls_first(), "h", "text").collect()
    want = collections.Counter((a["doc_id"], a["text"], b["text"]) for a, b in zip(ordered, [*ordered[1:], ordered[0]], strict=True))
    assert collections.Counter((r["doc_id"], r["text"], r["next_text"]) for r in got) == want


# ---- quality


def plain_measures(t):
    words = re.findall(r"[^\x20\x09-\x0D]+", t)
    seen, dup = set(), 0
    for line in t.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    grams = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
    count = collections.Counter(grams)
    covered = {j for i, g in enumerate(grams) if count[g] > 1 for j in range(i, i + 8)}
    return len(words), sum(map(len, words)), sum(t.count(c) for c in "#*$%&|<>"), dup, len(covered)


def test_quality_measures_equal_brute_force(spark, tiny, docs_of, odd_rows):
    docs = docs_of([r for r in odd_rows if r[0] is not None]).unionByName(queries.documents(spark, tiny).select("doc_id", "text", "lang", "source", "n_chars"))
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    got = collections.Counter((r["doc_id"], *(r[c] for c in names), r["base_failed"]) for r in host_quality.judged(docs).collect())
    want = collections.Counter()
    for r in docs.collect():
        m = plain_measures(r["text"] or "")
        want[(r["doc_id"], *m, m[0] < 20 or 100 * m[4] > 30 * m[0])] += 1
    assert got == want


def test_bad_host_takes_its_documents_along(docs_of):
    good = " ".join(f"w{i}" for i in range(50))
    rows = [(i, "too short", "en", "bad") for i in range(200)] + [(500, good, "en", "bad")] + [(1000 + i, good, "en", f"h{i % 5}") for i in range(200)]
    kept = {r["doc_id"] for r in host_quality.judged(docs_of(rows)).where("kept").collect()}
    assert kept == {1000 + i for i in range(200)}


# ---- shingle join


def plain_components(rows):
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} or ({tuple(w)} if w else set())
    ids = sorted(sets)
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= 75 * len(sets[a] | sets[b]):
                    x, y = find(a), find(b)
                    root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize("seed", range(2))
def test_join_equals_all_pairs(docs_of, seed):
    rng = random.Random(seed)
    passage = text_of(rng, 60, 10_000)
    rows = []
    for g in range(12):
        base = [f"g{g}w{k}" for k in range(rng.randint(3, 120))]
        for _ in range(rng.randint(1, 9)):
            w = list(base)
            for _ in range(rng.randint(0, 6)):
                w[rng.randrange(len(w))] = f"e{rng.random()}"
            w = w[: rng.randint(max(1, len(w) - 15), len(w))]
            rows.append((len(rows), " ".join(w) + (f"\n{passage}" if g % 3 == 0 else "")))
    rows += [(len(rows) + k, t) for k, t in enumerate(["", None, "a b", "A b", "a b c d e", "x " * 30])]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.near_duplicates(docs_of([(i, t, "en", "s") for i, t in rows])).collect()}
    assert got == plain_components(rows)


def test_join_over_classes(docs_of):
    """Groups of copies that share a long passage and hardly miss the threshold, so that the last merges are needed."""
    rng = random.Random(9)
    core = [f"c{k}" for k in range(150)]
    rows = []
    for _ in range(90):
        w = list(core)
        for _ in range(rng.randint(2, 9)):
            w[rng.randrange(len(w))] = f"e{rng.randint(0, 40)}"
        rows.append((len(rows) + 1, " ".join(w)))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.near_duplicates(docs_of([(i, t, "en", "s") for i, t in rows])).collect()}
    assert got == plain_components(rows)


def test_heap_merge_counts_members():
    lists = [np.array(x) for x in ([1, 3, 5], [1, 2, 5], [5], [])]
    assert shingle_join.merged(lists, lambda _: 2) == [1, 5] and shingle_join.merged(lists, lambda m: 3 if m == 5 else 9) == [5]
    assert shingle_join.merged([], lambda _: 1) == []


def test_one_of_each_with_repeated_ids(docs_of):
    base = [f"w{k}" for k in range(80)]
    near = " ".join([*base[:40], "x", *base[41:]])
    rows = [(7, " ".join(base), "en", "a"), (3, near, "en", "a"), (3, "another text of its own here now", "en", "a"), (9, near, "en", "b"), (9, near, "en", "b")]
    rows += [(5, "repeated row with some words", "en", "a")] * 3 + [(None, near, "en", "a"), (8, "", "en", "a"), (8, None, "en", "a")]
    kept = collections.Counter((r["doc_id"], r["text"]) for r in shingle_join.one_of_each(docs_of(rows)).collect())
    assert kept == {(3, near): 1, (3, rows[2][1]): 1, (5, rows[5][1]): 1, (None, near): 1, (8, ""): 1, (8, None): 1}


# ---- packing


def test_best_fit_and_bound():
    rng = np.random.default_rng(0)
    for n in (1, 7, 300):
        sizes = rng.integers(1, 1025, n)
        bins, offsets = packing.best_fit_decreasing(sizes, 1024)
        fill = collections.defaultdict(int)
        for b, o, s in sorted(zip(bins.tolist(), offsets.tolist(), sizes.tolist(), strict=True)):
            assert fill[b] == o
            fill[b] += s
        assert max(fill.values()) <= 1024 and packing.lower_bound(sizes, 1024) <= len(fill)
    assert packing.lower_bound(np.array([600, 600, 600]), 1024) == 3
    assert packing.lower_bound(np.array([342, 342, 342, 342]), 1024) == 2


def test_packed_documents_round_trip(spark, tiny):
    docs = queries.documents(spark, tiny)
    tok = Tokenizer.from_file(JSON)
    got = packing.packed_documents(docs, RANKS, JSON).collect()
    by_doc = collections.defaultdict(list)
    by_seq = collections.defaultdict(list)
    for r in got:
        by_doc[r["doc_id"]].append(r)
        by_seq[r["sequence_id"]].append((r["offset"], r["length"]))
    for r in docs.collect():
        ids = [*tok.encode(r["text"] or "", add_special_tokens=False).ids, 2]
        at = 0
        for p in sorted(by_doc[r["doc_id"]], key=lambda x: x["piece"]):
            part = np.array(ids[at : at + p["length"]], "<u4")
            assert p["start"] == at and zlib.crc32(part.tobytes()) == p["ids_crc32"]
            at += p["length"]
        assert at == len(ids)
    for spans in by_seq.values():
        at = 0
        for o, n in sorted(spans):
            assert o == at
            at += n
        assert at <= 1024
    total = sum(r["length"] for r in got)
    assert len(by_seq) <= 1.1 * total / 1024 + 1


def test_packing_follows_places_and_bounds_parts(spark, docs_of, monkeypatch):
    monkeypatch.setattr(packing, "PART_PIECES", 64)
    monkeypatch.setattr(packing, "POOL_PIECES", 128)
    rng = random.Random(4)
    rows = [(None if i % 3 else 5, text_of(rng, rng.randint(1, 900)) if i % 4 else "same text", "en", "a") for i in range(600)]
    docs = docs_of(rows).coalesce(1).withColumn("p", F.monotonically_increasing_id())
    got = packing.packed_documents(docs, RANKS, JSON, place=F.col("p")).collect()
    fill = collections.Counter()
    for r in got:
        fill[r["sequence_id"]] += r["length"]
    assert max(fill.values()) <= 1024
    total = sum(fill.values())
    assert len(fill) <= 1.06 * packing.lower_bound(np.array([r["length"] for r in got]), 1024) + 2 and len(fill) * 1024 >= total


# ---- language


def test_forward_sums_all_segmentations():
    pieces = Pieces([b" a", b"ab", b"b", b"a", b" "])
    prob = np.full((len(pieces.pieces), 1), 1e-9)
    prob[:5, 0] = [0.3, 0.2, 0.1, 0.25, 0.15]
    got = math.exp(language_id.forward(pieces, prob, np.frombuffer(b"ab", np.uint8), np.array([0, 2]))[0, 0])
    assert abs(got - (0.3 * 0.1 + 0.15 * 0.2 + 0.15 * 0.25 * 0.1)) < 1e-6


def test_all_segmentations_of_long_runs(monkeypatch):
    """Sums and expected counts by plain recursion, also where a word is longer than products can tell."""
    rng = random.Random(1)
    pieces = Pieces([b"ab", b"abc", b"bc", b"a", b"cab", b"bb", b" a", b" ab", b"ccc", b"abcabc"])
    prob = np.random.default_rng(0).random((len(pieces.pieces), 2))
    prob /= prob.sum(axis=0)
    number = {p: i for i, p in enumerate(pieces.pieces)}
    words = [bytes(rng.choice(b"abc ") for _ in range(rng.randint(1, 60))) for _ in range(100)] + [b"abc" * 3000]
    raw, bounds = np.frombuffer(b"".join(words), np.uint8), np.concatenate([[0], np.cumsum([len(w) for w in words])])

    def plain(w):
        sums = [np.zeros(2)]
        for j in range(1, len(w) + 1):
            terms = [sums[i] + np.log(prob[number[w[i:j]]]) for i in range(max(0, j - 6), j) if w[i:j] in number]
            sums.append(np.logaddexp.reduce(terms))
        return sums[-1]

    want = np.array([plain(w) for w in words])
    counts = []
    for limit in (segments.plain_length, lambda p: 3):
        monkeypatch.setattr(segments, "plain_length", limit)
        assert np.allclose(segments.log_sums(pieces, prob, raw, bounds), want)
        counts.append(segments.expected_counts(pieces, prob[:, 0], raw, bounds, np.ones((len(words), 1))))
    assert np.allclose(*counts)
    lengths = np.array([len(p) for p in pieces.pieces])
    assert abs((counts[0][:, 0] * lengths).sum() - len(raw)) < 1e-3  # every byte is covered once


def test_whole_vocabulary_is_used():
    assert len(language_id.vocabulary(PIECES).pieces) >= len(sentence_pieces(PIECES))


def test_languages_held_out(spark, tiny):
    docs = queries.documents(spark, tiny)
    got = language_id.predicted_languages(docs, PIECES).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert got and sum(r["lang"] == r["lang_pred"] for r in got) >= 0.95 * len(got)


# ---- pipeline


def test_pipeline(spark, tiny):
    """Every stage against a plain version on what the stage before kept."""
    import corpus_pipeline as P
    from sparseanon.llm.store import written

    docs = written(queries.documents(spark, tiny), "t")
    kept = [{r["doc_id"]: r for r in docs.collect()}]
    for name, stage in P.STAGES[:-1]:
        docs = written(stage(spark, docs, tiny), "t")
        assert docs.columns == P.COLUMNS, name
        kept.append({r["doc_id"]: r for r in docs.collect()})
    given, named, cut, single, mixed = kept
    assert all(not re.search(r"[^\W\d_]", given[i]["text"] or "") or len(given[i]["text"]) < 60 for i in given.keys() - named.keys())
    assert sum(named[i]["lang"] == given[i]["lang"] for i in named) >= 0.98 * len(named)
    sites, first = collections.defaultdict(set), {}
    for i in sorted(named):
        for line in {x.strip(" ") for x in named[i]["text"].split("\n")} - {""}:
            sites[line].add(named[i]["source"])
            first.setdefault(line, i)
    need = lambda x: 10 if len(x) < 20 else 2 if x.count(" ") >= 49 else 5
    left = {i: "\n".join(x for x in r["text"].split("\n") if not (x.strip(" ") and len(sites[x.strip(" ")]) >= need(x.strip(" ")) and i > first[x.strip(" ")])) for i, r in named.items()}
    assert {i: r["text"] for i, r in cut.items()} == {i: t for i, t in left.items() if t == named[i]["text"] or t.strip(" ")}
    component = plain_components([(i, r["text"]) for i, r in cut.items()])
    assert single.keys() == {c for _, c in component.values()} and all(single[i]["text"] == cut[i]["text"] for i in single)
    assert mixed == single
    ordered = [r["doc_id"] for r in docs.select("doc_id", P.file_order(docs).alias("p")).orderBy("p").collect()]
    assert ordered == [r["doc_id"] for r in source_mixing.mixed(spark.createDataFrame(list(single.values()), docs.schema)).orderBy("position").collect()]
    packed = P.STAGES[-1][1](spark, docs, tiny).collect()
    tok = Tokenizer.from_file(JSON)
    assert collections.Counter(r["doc_id"] for r in packed) == {i: -(-(len(tok.encode(r["text"] or "", add_special_tokens=False).ids) + 1) // 1024) for i, r in mixed.items()}


def test_pipeline_on_odd_rows(spark, docs_of, odd_rows):
    import corpus_pipeline as P

    docs = docs_of(odd_rows).withColumn("position", F.lit("clash"))
    for _, stage in P.STAGES:
        docs = stage(spark, docs, "")
    assert docs.count() > 0
