"""Fingerprints of documents from closed syncmers, in DataFrame functions alone.

A text is the sequence of its code points, A to Z lower-cased. Of its substrings
of K characters (k-mers) those are chosen, as anchors, whose smallest hash over the
inner substrings of S characters stands at either edge. Whether a k-mer is chosen
depends on its own characters alone, so that an edit changes only the anchors it
touches, and the anchors of a text made of parts of others are those of the parts and
of the seams. A fingerprint has one number for each anchor, in the order of the
text: the hash of the k-mer and of the distance to the next anchor. The likeness of
two texts is the share of numbers they have in common: anchors that match, and
stand alike to the next.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .columns import let
from .store import buckets_for, planned_bytes

S = 6
#: Inner substrings of a k-mer: 2 at the edges and 16, whose minimum is taken by halves, between them.
INNER = 18
K = S + INNER - 1
#: Long texts are worked on in blocks of so many k-mers.
BLOCK = 1 << 15
BUCKET_BYTES = 8 << 20
MOST_BUCKETS = 1 << 17
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
FIRST_ID = -(1 << 63)


def code_points(text: Column) -> Column:
    """Four bytes for each code point, A to Z lower-cased."""
    return F.encode(F.translate(text, UPPER, LOWER), "UTF-32")


def _piece(points: Column, at: Column, n: int) -> Column:
    return F.substring(points, at * 4 + 1, F.lit(4 * n))


def _length(points: Column) -> Column:
    return F.floor(F.octet_length(points) / 4).cast("int")


def _of_block(points: Column, base: Column) -> Column:
    """Anchors of a block of at least K code points, the first of which is the text's number ``base``."""
    n = _length(points)
    hashes = F.transform(F.sequence(F.lit(0), n - S), lambda i: F.xxhash64(_piece(points, i, S)))

    def halved(h: Column, gap: int) -> Column:
        return F.zip_with(h, F.slice(h, gap + 1, F.size(h)), lambda x, y: F.least(x, y))  # least passes over what is beyond the end

    def chosen(h: Column) -> Column:
        def among(inner: Column) -> Column:
            edge = lambda i: F.least(F.get(h, i), F.get(h, i + INNER - 1)) <= F.get(inner, i + 1)
            at = F.filter(F.sequence(F.lit(0), n - K), edge)
            return F.transform(at, lambda i: F.struct((base + i).alias("at"), F.xxhash64(_piece(points, i, K)).alias("hash")))

        return let(halved(h, 1), lambda m2: let(halved(m2, 2), lambda m4: let(halved(m4, 4), lambda m8: let(halved(m8, 8), among))))

    return let(hashes, chosen)


def anchors_of(points: Column) -> Column:
    """array<struct<at, hash>> of the closed syncmers of ``code_points``, in order."""

    def of(p: Column) -> Column:
        last = _length(p) - K
        block = lambda b: let(F.substring(p, b * 4 + 1, F.lit(4 * (BLOCK + K - 1))), lambda part: _of_block(part, b))
        none = F.array().cast("array<struct<at:int,hash:bigint>>")
        return F.when(last >= 0, F.flatten(F.transform(F.sequence(F.lit(0), F.greatest(last, F.lit(0)), F.lit(BLOCK)), block))).otherwise(none)

    return let(points, of)


def numbers_of(anchors: Column, text: Column) -> Column:
    """array<bigint> of 32-bit numbers, one for each anchor; without any, one for the whole text; none for an empty text."""
    mark = lambda x: F.shiftrightunsigned(x, 32)
    whole = F.array(mark(F.xxhash64(F.translate(text, UPPER, LOWER))))

    def numbers(found: Column) -> Column:
        pairs = F.zip_with(found, F.slice(found, 2, F.size(found)), lambda x, y: mark(F.xxhash64(x["hash"], F.coalesce(y["at"] - x["at"], F.lit(0)))))
        return F.when(F.size(found) > 0, pairs).when(text == "", F.array().cast("array<bigint>")).otherwise(whole)

    return let(anchors, numbers)


def as_text(numbers: Column) -> Column:
    """Hexadecimal form: 8 digits for each number."""
    return F.array_join(F.transform(numbers, lambda x: F.lpad(F.hex(x), 8, "0")), "")


def likeness(a: Column, b: Column) -> Column:
    """0 to 1: distinct numbers in both of those in either; only empty texts have none, and are alike."""
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(a, b)) / union)


def anchors(docs: DataFrame) -> DataFrame:
    """(doc_id, at, hash): each chosen k-mer with the number of its first code point."""
    return docs.where("text is not null").select("doc_id", F.inline(anchors_of(code_points(F.col("text")))))


def matched_runs(a: DataFrame, b: DataFrame) -> DataFrame:
    """Positional matches of two tables of anchors: for each pair of documents and
    each shift between their places, the first and last matching place in ``a`` and the number of matches."""
    left = a.select(F.col("doc_id").alias("doc_a"), F.col("at").alias("at_a"), "hash")
    right = b.select(F.col("doc_id").alias("doc_b"), F.col("at").alias("at_b"), "hash")
    both = left.join(right, "hash").withColumn("shift", F.col("at_b") - F.col("at_a"))
    return both.groupBy("doc_a", "doc_b", "shift").agg(F.min("at_a").alias("first"), F.max("at_a").alias("last"), F.count(F.lit(1)).alias("n"))


def edited(text: Column, following: Column) -> Column:
    """``text`` with its last half of code points replaced by the first as many of ``following``."""
    half = F.floor(F.length(text) / 2).cast("int")
    return F.concat(F.substring(text, F.lit(1), F.length(text) - half), F.substring(following, F.lit(1), half))


def edited_anchors(text: Column, own: Column, next_anchors: Column, changed: Column) -> Column:
    """Anchors of ``edited``, from those of both texts and the k-mers over the seam."""
    def joined(n: Column) -> Column:
        half = F.floor(n / 2).cast("int")
        seam = n - half
        begin = F.greatest(seam - (K - 1), F.lit(0))
        over = anchors_of(code_points(F.substring(changed, begin + 1, seam + (K - 1) - begin)))
        moved = lambda xs, by: F.transform(xs, lambda x: F.struct((x["at"] + by).alias("at"), x["hash"].alias("hash")))
        before = F.filter(own, lambda x: x["at"] + K <= seam)
        after = F.filter(next_anchors, lambda x: x["at"] + K <= half)
        return F.concat(before, moved(over, begin), moved(after, seam))

    return let(F.length(text), joined)  # bound, so that it isn't counted again for each anchor


def _placed(docs: DataFrame) -> DataFrame:
    """Rows with ``bucket``, which rises with the order of rows, and for each bucket but the first its first row again
    (``halo``) in the bucket before, so that a row and the next stand together.

    Buckets are bounded by quantiles of doc_id; one doc_id (or none at all) with so many rows that several
    quantiles fall on it is split over as many buckets by the texts' hashes.
    """
    n = buckets_for(planned_bytes(docs), BUCKET_BYTES, 64, MOST_BUCKETS)
    keyed = docs.select("*", F.coalesce("doc_id", F.lit(FIRST_ID)).alias("id"), F.shiftrightunsigned(F.xxhash64("text"), 1).alias("h"))
    bounds = sorted(keyed.select(F.percentile_approx("id", [i / n for i in range(1, n)], 10 * n).alias("q")).first()["q"] or [])
    steps = F.array(*[F.lit(1 << k) for k in reversed(range(max(1, len(bounds).bit_length())))])

    def below(fits: Callable[[Column], Column]) -> Column:
        """How many bounds fit; those that do come first."""
        return F.aggregate(steps, F.lit(0), lambda low, step: F.when(F.coalesce(fits(F.get(F.lit(bounds), low + step - 1)), F.lit(False)), low + step).otherwise(low))

    if not bounds:
        return keyed.select("*", F.lit(0).alias("bucket"), F.lit(False).alias("halo"))
    counted = keyed.withColumn("_low", below(lambda x: x < F.col("id"))).withColumn("_high", below(lambda x: x <= F.col("id")))
    share = F.floor(F.col("h") / F.lit(float(1 << 63)) * (F.col("_high") - F.col("_low") + 1))
    rows = counted.withColumn("bucket", (F.col("_low") + F.least(share, F.col("_high") - F.col("_low"))).cast("int")).drop("_low", "_high")
    first = rows.groupBy("bucket").agg(F.min(F.struct("id", "h")).alias("k"))
    before = first.select("bucket", "k", F.lag("bucket").over(Window.orderBy("bucket")).alias("before")).where("before is not null")
    at = before.select(F.col("k.id").alias("id"), F.col("k.h").alias("h"), "bucket", "before")
    again = rows.join(F.broadcast(at), ["id", "h", "bucket"]).groupBy("before").agg(*[F.first(c).alias(c) for c in ("doc_id", "text", "id", "h")])
    halo = again.select("doc_id", "text", "id", "h", F.col("before").alias("bucket"), F.lit(True).alias("halo"))
    return rows.withColumn("halo", F.lit(False)).unionByName(halo)


def next_rows(docs: DataFrame, made: Callable[[Column], Column]) -> DataFrame:
    """doc_id, text, anchors (what ``made`` makes of the text), and next_text and next_anchors of the next row.

    The order is by doc_id; after the last row comes the first. Null texts are empty. Null doc_ids come
    first; equal doc_ids are in order of their texts' hashes.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    keys = ["bucket", "id", "h", "text", "halo"]
    # dealt and sorted before anchors are made, so that texts alone are moved
    dealt = _placed(rows).repartition("bucket").sortWithinPartitions(*keys).withColumn("anchors", made(F.col("text")))
    order = Window.partitionBy("bucket").orderBy(*keys[1:])
    placed = dealt.select("*", F.lead("text").over(order).alias("next_text"), F.lead("anchors").over(order).alias("next_anchors")).where(~F.col("halo"))
    key = [F.coalesce("doc_id", F.lit(FIRST_ID)).alias("id"), F.shiftrightunsigned(F.xxhash64("text"), 1).alias("h")]
    first = rows.select(*key, "text").orderBy("id", "h", "text").first()
    first_text = F.lit(first["text"] if first else "")
    after = F.when(F.col("next_text").isNull(), made(first_text)).otherwise(F.col("next_anchors"))
    return placed.select("doc_id", "text", "anchors", F.coalesce("next_text", first_text).alias("next_text"), after.alias("next_anchors"))


def fingerprints(docs: DataFrame) -> DataFrame:
    """For every row: n_chars, edited_sha256, the fingerprints of the text and the edited text, and their likenesses.

    Null texts are empty, and have an empty fingerprint; a text of under K characters or without an
    anchor has one number for the whole text. Repeated rows are all returned, each edited with the row that
    comes next; other columns are ignored.
    """
    rows = next_rows(docs, lambda text: anchors_of(code_points(text)))
    text, own, after = F.col("text"), F.col("anchors"), F.col("next_anchors")
    changed = rows.withColumn("changed", edited(text, F.col("next_text")))
    printed = changed.select(
        "doc_id",
        F.length("text").cast("long").alias("n_chars"),
        F.sha2("changed", 256).alias("edited_sha256"),
        numbers_of(own, text).alias("a"),
        numbers_of(edited_anchors(text, own, after, F.col("changed")), F.col("changed")).alias("b"),
        numbers_of(after, F.col("next_text")).alias("c"),
    )
    return printed.select(
        "doc_id", "n_chars", "edited_sha256",
        as_text(F.col("a")).alias("fingerprint"), as_text(F.col("b")).alias("edited_fingerprint"),
        likeness(F.col("a"), F.col("b")).cast(T.DoubleType()).alias("near_edited"),
        likeness(F.col("a"), F.col("c")).cast(T.DoubleType()).alias("near_next"),
    )
