"""Removal of lines that stand on many sites.

A line is named by two 64-bit hashes of its trimmed text. Lines are first
thinned by what plain aggregates prove: a line with too few places, or on one
site only, can't be boilerplate. Of the others, one HyperLogLog sketch of sites
per line is built by aggregation, partial sketches merging on the way. Lines
whose estimate is within a band around the threshold are counted exactly.
Boilerplate goes from every document but the one with the smallest doc_id.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import written

#: Sites that make a line boilerplate: of usual length, of under ``SHORT_CHARS`` characters, and of ``LONG_WORDS`` words or more.
MIN_SITES, SHORT_SITES, LONG_SITES = 5, 10, 2
SHORT_CHARS, LONG_WORDS = 20, 50
LOG_K = 12
#: Five standard errors of a sketch with 2**LOG_K registers.
BAND = 5 * 1.04 / (1 << LOG_K // 2)


def _key(text: F.Column) -> list[F.Column]:
    return [F.xxhash64(text).alias("h1"), F.xxhash64(F.lit(1), text).alias("h2")]


def sites_needed(line: F.Column, min_sites: int) -> F.Column:
    """On how many sites a line must stand: short ones on twice as many as usual ones, a passage of many words on two.

    Words are counted as blanks and one more.
    """
    scaled = lambda sites: F.lit(max(1, -(-sites * min_sites // MIN_SITES)))
    blanks = F.length(line) - F.length(F.replace(line, F.lit(" "), F.lit("")))
    return F.when(F.length(line) < SHORT_CHARS, scaled(SHORT_SITES)).when(blanks >= LONG_WORDS - 1, scaled(LONG_SITES)).otherwise(F.lit(min_sites))


def _lines(docs: DataFrame, site: str, min_sites: int) -> DataFrame:
    """Each line with anything in it: its key and the sites it needs, its document's site and key, and its place."""
    return (
        docs.select(
            F.col("doc_id").alias("doc"),
            F.xxhash64("text", F.col("doc_id").isNull()).alias("text_key"),
            F.xxhash64(F.col(site).cast("string")).alias("site_key"),
            F.col(site).isNotNull().alias("sited"),
            F.posexplode(F.split("text", "\n")).alias("at", "raw"),
        )
        .withColumn("line", F.trim("raw"))
        .where(F.length("line") > 0)
        .select("doc", "text_key", F.when(F.col("sited"), F.col("site_key")).alias("site"), "at", sites_needed(F.col("line"), min_sites).alias("need"), *_key(F.col("line")))
    )


def boilerplate(docs: DataFrame, site: str = "source", min_sites: int = MIN_SITES) -> DataFrame:
    """(h1, h2, first_doc) of the lines that stand on at least as many sites as they need."""
    lines = _lines(docs, site, min_sites)
    proven = lines.groupBy("h1", "h2").agg(
        F.count("site").alias("places"), F.min("site").alias("lo"), F.max("site").alias("hi"), F.min("doc").alias("first_doc"), F.min("need").alias("need")
    )
    spread = written(proven.where((F.col("places") >= F.col("need")) & ((F.col("lo") < F.col("hi")) | (F.col("need") <= 1))).select("h1", "h2", "first_doc", "need"), "spread")
    sketched = (
        lines.where("site is not null")
        .drop("need")
        .join(spread, ["h1", "h2"])
        .groupBy("h1", "h2")
        .agg(F.hll_sketch_agg("site", LOG_K).alias("sketch"), F.first("first_doc").alias("first_doc"), F.first("need").alias("need"))
        .select("h1", "h2", "first_doc", "need", F.hll_sketch_estimate("sketch").alias("sites"))
    )
    margin = F.greatest(F.lit(1.0), F.lit(BAND) * F.col("need"))
    sketched = written(sketched.where(F.col("sites") >= F.col("need") - margin), "sketched")
    near = sketched.where(F.col("sites") <= F.col("need") + margin).select("h1", "h2", "first_doc", "need")
    exact = (
        lines.drop("need")
        .join(near, ["h1", "h2"])
        .groupBy("h1", "h2")
        .agg(F.count_distinct("site").alias("n"), F.first("first_doc").alias("first_doc"), F.first("need").alias("need"))
        .where(F.col("n") >= F.col("need"))
    )
    sure = sketched.where(F.col("sites") > F.col("need") + margin)
    return written(sure.select("h1", "h2", "first_doc").union(exact.select("h1", "h2", "first_doc")), "boilerplate")


def without_boilerplate(docs: DataFrame, site: str = "source", min_sites: int = MIN_SITES) -> DataFrame:
    """``docs`` with the boilerplate lines taken out of text, and n_removed (long).

    A line counts for a site if a document with that site holds it; null sites
    don't count. How many sites make boilerplate depends on the line's length, see ``sites_needed``.
    The document with the smallest doc_id that holds a line keeps it, in all its
    places; a line whose documents all lack a doc_id is kept everywhere. Null
    texts stay null. Repeated rows are all returned, treated alike. Other columns
    pass through; columns named n_removed or like the working columns here are replaced.
    """
    found = boilerplate(docs, site, min_sites)
    gone = (
        _lines(docs, site, min_sites)
        .join(found, ["h1", "h2"])
        .where(F.col("first_doc").isNotNull() & (F.col("doc").isNull() | (F.col("doc") > F.col("first_doc"))))
        .groupBy(F.coalesce("doc", F.lit(-1)).alias("_doc"), "text_key")
        .agg(F.collect_set("at").alias("_gone"))
        .withColumnRenamed("text_key", "_text_key")
    )
    names = [c for c in docs.columns if c not in ("n_removed", "_doc", "_text_key", "_gone")]
    keyed = docs.select(*names, F.coalesce("doc_id", F.lit(-1)).alias("_doc"), F.xxhash64("text", F.col("doc_id").isNull()).alias("_text_key"))
    lines = F.split("text", "\n")
    kept = F.filter(lines, lambda _, i: ~F.array_contains(F.col("_gone"), i))
    text = F.when(F.col("_gone").isNull(), F.col("text")).otherwise(F.array_join(kept, "\n"))
    removed = F.coalesce(F.size("_gone"), F.lit(0)).cast("long")
    out = keyed.join(gone, ["_doc", "_text_key"], "left").withColumn("n_removed", F.when(F.col("_gone").isNull(), 0).otherwise(removed).cast("long"))
    return out.select(*[text.alias("text") if c == "text" else F.col(c) for c in names], "n_removed")
