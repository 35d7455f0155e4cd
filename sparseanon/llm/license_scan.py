"""License detection by ordered signature rules, in DataFrame functions alone.

A text is lower-cased (A to Z) and reduced to its words, one blank apart. Rules
are regexes over that form, each with a keyword it can't match without; a text
is put to a rule only if it holds the rule's keyword. Rules
with a plus sign see a form that keeps it behind a version, with the words at
the same places. A detection is a span of words. One that lies
within another's span is suppressed if the other has the higher priority, or
the same priority and a longer span, or the same of both and an earlier rule.
Detections of the base phrases are never suppressed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .columns import let

#: The base phrases and their labels.
BASE_PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

GAPS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: A plus sign that ends a word with a digit, and a letter to stand for it while gaps are cut; texts that hold it get another.
PLUS, PLUS_MARK, OTHER_MARK = r"(?<=[0-9])[ \t]*\+(?=[\x00-\x2F\x3A-\x60\x7B-\x7F]|\z)", "\uE000", "\uE001"


def _version(v: str) -> str:
    """A version as words: 2.0 is also 2, v2 and v2 0."""
    head, _, tail = v.partition(".")
    rest = f"(?: {tail})?" if tail in ("", "0") else f" {tail}"
    return rf"(?:version |v |ver )?v?{head}{rest if tail else ''}"


def signature_rules() -> list[tuple[str, int, str, str]]:
    """(label, priority, keyword, regex), in order. Families of licenses times their versions and wordings."""
    rules: list[tuple[str, int, str, str]] = []

    def add(label: str, priority: int, keyword: str, *patterns: str) -> None:
        rules.extend((label, priority, keyword, p) for p in patterns)

    elements = {
        "by": "attribution",
        "by sa": "attribution share ?alike",
        "by nd": "attribution no ?deriv(?:ative)?s?",
        "by nc": "attribution non ?commercial",
        "by nc sa": "attribution non ?commercial share ?alike",
        "by nc nd": "attribution non ?commercial no ?deriv(?:ative)?s?",
    }
    for short, long in elements.items():
        label = "cc-" + short.replace(" ", "-")
        for v in ("1.0", "2.0", "2.5", "3.0", "4.0"):
            add(f"{label}-{v}", 90, "cc by", f"cc {short} {_version(v)}")
            add(f"{label}-{v}", 90, "creative commons", f"creative commons {long} {_version(v)}(?: international| unported| generic)?(?: public)?(?: licen[cs]e)?")
        add(label, 70, "cc by", f"cc {short}")
        add(label, 70, "creative commons", f"creative commons {long}(?: licen[cs]e)?")
        add(label, 85, "licenses", f"creativecommons org licenses {short}(?: [1-4] [05])?")
    add("cc0-1.0", 80, "cc0", "cc0(?: 1 0)?(?: universal)?")
    add("cc-unspecified", 20, "creative commons", "creative commons licen[cs]e")
    for label, name, short, versions in (
        ("gpl", "gnu general public licen[cs]e", "gpl", ("1.0", "2.0", "3.0")),
        ("lgpl", "gnu (?:lesser|library) general public licen[cs]e", "lgpl", ("2.0", "2.1", "3.0")),
        ("agpl", "gnu affero general public licen[cs]e", "agpl", ("1.0", "3.0")),
        ("gfdl", "gnu free documentation licen[cs]e", "gfdl", ("1.1", "1.2", "1.3")),
    ):
        for v in versions:
            add(f"{label}-{v}-or-later", 95, "gnu", rf"{name} (?:as published by the free software foundation )?(?:either )?{_version(v)} (?:of the license )?or (?:at your option )?(?:any )?later(?: version)?")
            add(f"{label}-{v}-or-later", 95, short, rf"{short} ?{_version(v)} or later", rf"{short} ?{_version(v)}\+")
            add(f"{label}-{v}-or-later", 95, "gnu", rf"{name} {_version(v)}\+")
            add(f"{label}-{v}", 85, "gnu", f"{name} {_version(v)}")
            add(f"{label}-{v}", 85, short, f"{short} ?{_version(v)}(?: only)?")
        add(label, 60, "gnu", name)
        add(label, 50, short, f"{short}(?: licen[cs]ed?)?")
    for label, name, short, versions in (
        ("apache", "apache(?: software)? licen[cs]e", "apache", ("1.0", "1.1", "2.0")),
        ("mpl", "mozilla public licen[cs]e", "mpl", ("1.0", "1.1", "2.0")),
        ("epl", "eclipse public licen[cs]e", "epl", ("1.0", "2.0")),
        ("eupl", "european union public licen[cs]e", "eupl", ("1.0", "1.1", "1.2")),
        ("cddl", "common development and distribution licen[cs]e", "cddl", ("1.0", "1.1")),
        ("cpl", "common public licen[cs]e", "cpl", ("1.0",)),
        ("ofl", "sil open font licen[cs]e", "ofl", ("1.0", "1.1")),
        ("afl", "academic free licen[cs]e", "afl", ("1.1", "2.1", "3.0")),
        ("osl", "open software licen[cs]e", "osl", ("1.0", "2.1", "3.0")),
        ("artistic", "artistic licen[cs]e", "artistic", ("1.0", "2.0")),
        ("elastic", "elastic licen[cs]e", "elastic", ("1.0", "2.0")),
        ("sspl", "server side public licen[cs]e", "sspl", ("1.0",)),
        ("busl", "business source licen[cs]e", "busl", ("1.1",)),
        ("odbl", "open (?:data commons open )?database licen[cs]e", "odbl", ("1.0",)),
        ("php", "php licen[cs]e", "php", ("3.0", "3.01")),
        ("psf", "python software foundation licen[cs]e", "psf", ("2.0",)),
        ("zpl", "zope public licen[cs]e", "zpl", ("2.0", "2.1")),
        ("lppl", "latex project public licen[cs]e", "lppl", ("1.0", "1.2", "1.3")),
        ("ms-pl", "microsoft public licen[cs]e", "ms pl", ()),
        ("ms-rl", "microsoft reciprocal licen[cs]e", "ms rl", ()),
        ("unlicense", "the unlicense", "unlicense", ()),
        ("boost", "boost software licen[cs]e", "bsl", ("1.0",)),
    ):
        for v in versions:
            add(f"{label}-{v}", 90, "licen", f"{name} {_version(v)}", f"{_version(v)} of the {name}", rf"(?:under|by) (?:the )?{short} {_version(v)} licen[cs]e")
        add(label, 60, "licen", name)
    for n, word in (("0", "zero"), ("2", "two"), ("3", "three"), ("4", "four")):
        add(f"bsd-{n}-clause", 90, "bsd", f"(?:bsd {n} clause|{n} clause bsd|{word} clause bsd)(?: licen[cs]e)?")
    add("bsd-2-clause", 95, "redistribution and use", "redistribution and use in source and binary forms with or without modification are permitted")
    add("bsd", 50, "bsd", "(?:under (?:a |the )?)?bsd(?: style)? licen[cs]e")
    add("mit", 95, "permission is hereby", "permission is hereby granted free of charge to any person obtaining a copy")
    add("mit", 80, "mit licen", "(?:(?:under|is|the) )?(?:the )?mit licen[cs]ed?", "mit licen[cs]e(?: terms)?")
    add("mit", 70, "expat", "expat licen[cs]e")
    add("isc", 80, "isc licen", "isc licen[cs]e")
    add("isc", 90, "permission to use", "permission to use copy modify and or distribute this software for any purpose")
    add("zlib", 80, "zlib", "zlib(?: libpng)? licen[cs]e")
    add("wtfpl", 80, "wtfpl", "wtfpl(?: version 2)?")
    add("openssl", 80, "openssl", "openssl licen[cs]e")
    add("public-domain", 70, "public domain", "(?:released|dedicated|placed|is) (?:in|in to|into|to) the public domain", "public domain dedication")
    add("public-domain", 40, "public domain", "public domain")
    add("proprietary", 60, "proprietary", "proprietary and confidential", "proprietary licen[cs]e")
    add("proprietary", 50, "rights reserved", "all rights reserved")
    add("copyright-notice", 40, "copyright", r"copyright (?:c )?(?:19|20)\d\d(?: (?:19|20)\d\d)?")
    add("commercial", 50, "commercial licen", "commercial licen[cs]e")
    identifiers = (
        "0bsd aal afl 3 0|agpl 3 0|apache 2 0|artistic 2 0|bsd 2 clause|bsd 3 clause|bsl 1 0|cc0 1 0|cc by 4 0|cc by sa 4 0|"
        "cc by nc 4 0|cddl 1 0|ecl 2 0|epl 1 0|epl 2 0|eupl 1 2|gfdl 1 3|gpl 2 0|gpl 3 0|isc|lgpl 2 1|lgpl 3 0|mit|mit 0|"
        "mpl 2 0|ms pl|ncsa|odbl 1 0|ofl 1 1|osl 3 0|postgresql|python 2 0|unlicense|upl 1 0|vim|w3c|wtfpl|zlib"
    ).split("|")
    for x in identifiers:
        add("spdx-" + x.replace(" ", "-"), 100, "spdx", f"spdx license identifier {x}(?: only| or later)?")
    add("license-mention", 10, "licen", "licen[cs]ed under(?: the)?(?: terms)?", "license agreement", "see (?:the )?license(?: file)?")
    return rules


def normal_form(text: Column) -> Column:
    """The words of a text, lower-cased, one blank apart."""
    return F.trim(F.regexp_replace(F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER), GAPS, " "))


def plus_form(text: Column) -> Column:
    """The normal form with plus signs kept at the end of words with a digit, as in gpl 2+."""
    lowered = F.translate(F.coalesce(text, F.lit("")), UPPER + PLUS_MARK, LOWER + OTHER_MARK)
    marked = F.regexp_replace(lowered, PLUS, PLUS_MARK)
    return F.translate(F.trim(F.regexp_replace(marked, GAPS, " ")), PLUS_MARK, "+")


def _blanks(x: Column) -> Column:
    return F.length(x) - F.length(F.replace(x, F.lit(" "), F.lit("")))


def _spans(padded: Column, pattern: Column) -> Column:
    """(w0, w1) of each match: its first word and the one after its last, words from 0."""
    whole = F.concat(F.lit("(?<= )(?:"), pattern, F.lit(")(?= )"))
    start = F.struct(F.lit(-1).alias("at"), F.array().cast("array<struct<w0:int,w1:int>>").alias("out"))

    def step(state: Column, pair: Column) -> Column:
        w0 = state["at"] + _blanks(pair["gap"])
        w1 = w0 + _blanks(pair["hit"])
        span = F.struct(w0.cast("int").alias("w0"), (w1 + 1).cast("int").alias("w1"))
        return F.struct(w1.cast("int").alias("at"), F.concat(state["out"], F.array(span)).alias("out"))

    def placed(found: Column) -> Column:
        gaps = F.slice(F.split(padded, whole, -1), 1, F.size(found))
        pairs = F.zip_with(gaps, found, lambda g, h: F.struct(g.alias("gap"), h.alias("hit")))
        return F.when(F.size(found) > 0, F.aggregate(pairs, start, step, lambda s: s["out"])).otherwise(start["out"])

    return let(F.regexp_extract_all(padded, whole, F.lit(0)), placed)


def _rule_table(rules: list[tuple[str, int, str, str]]) -> Column:
    """Rules by keyword, as a constant."""
    by_keyword: dict[str, list[Column]] = {}
    for i, (label, priority, keyword, pattern) in enumerate(rules):
        row = F.struct(F.lit(label).alias("label"), F.lit(priority).alias("priority"), F.lit(i).alias("rule"), F.lit(pattern).alias("pattern"))
        by_keyword.setdefault(keyword, []).append(row)
    return F.array(*[F.struct(F.lit(k).alias("keyword"), F.array(*v).alias("rules")) for k, v in by_keyword.items()])


def detections(norm: Column, rules: list[tuple[str, int, str, str]], plus: Column) -> Column:
    """array<struct<label, priority, rule, w0, w1>> of a normal form and the form with plus signs, before suppression."""
    pad = lambda x: F.concat(F.lit(" "), x, F.lit(" "))
    open_rules = F.flatten(F.transform(F.filter(_rule_table(rules), lambda g: F.contains(norm, g["keyword"])), lambda g: g["rules"]))

    def of_rule(r: Column) -> Column:
        return F.transform(
            _spans(pad(F.when(F.endswith(r["pattern"], F.lit("\\+")), plus).otherwise(norm)), r["pattern"]),
            lambda s: F.struct(r["label"].alias("label"), r["priority"].alias("priority"), r["rule"].alias("rule"), s["w0"].alias("w0"), s["w1"].alias("w1")),
        )

    return F.flatten(F.transform(open_rules, of_rule))


def surviving(found: Column) -> Column:
    """Detections that no other suppresses."""

    def stronger(e: Column, d: Column) -> Column:
        longer = (e["w1"] - e["w0"]) > (d["w1"] - d["w0"])
        same = (e["w1"] - e["w0"]) == (d["w1"] - d["w0"])
        return (e["priority"] > d["priority"]) | ((e["priority"] == d["priority"]) & (longer | (same & (e["rule"] < d["rule"]))))

    return F.filter(found, lambda d: ~F.exists(found, lambda e: (e["w0"] <= d["w0"]) & (e["w1"] >= d["w1"]) & stronger(e, d)))


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, base (spans of base phrases with label) and found (surviving detections) of every row.

    A null text is an empty one: no words, nothing found. Repeated rows and null
    doc_ids are returned as they are; other columns are ignored.
    """
    norm = docs.select("doc_id", normal_form(F.col("text")).alias("norm"), F.when(F.contains("text", F.lit("+")), plus_form(F.col("text"))).alias("plus"))
    blank = F.array().cast("array<struct<label:string,w0:int,w1:int>>")
    padded = F.concat(F.lit(" "), F.col("norm"), F.lit(" "))

    def places(phrase: str, label: str) -> Column:
        return F.transform(_spans(padded, F.lit(phrase)), lambda s: F.struct(F.lit(label).alias("label"), s["w0"].alias("w0"), s["w1"].alias("w1")))

    base = [F.when(F.contains(F.col("norm"), F.lit(p)), places(p, label)).otherwise(blank) for p, label in BASE_PHRASES.items()]
    n_words = F.when(F.col("norm") == "", 0).otherwise(_blanks(F.col("norm")) + 1).cast("long")
    raw = norm.select("doc_id", n_words.alias("n_words"), F.concat(*base).alias("base"), detections(F.col("norm"), signature_rules(), F.coalesce("plus", "norm")).alias("raw"))
    return raw.select("doc_id", "n_words", "base", surviving(F.col("raw")).alias("found"))
