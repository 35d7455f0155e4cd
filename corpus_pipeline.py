"""A pipeline from raw documents to packed training sequences, stage by stage.

Each stage takes (spark, docs, sf_dir) and returns a table; it is written in
the shared folder and read again before the next stage. All stages but the last
return the columns of documents, and every stage handles null and empty texts,
null columns, repeated rows, rows of one doc_id with different texts (which are
different documents), an empty table, and extra columns, which are dropped.
"""

from __future__ import annotations

from sparseanon import _tokenizer_assets
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sparseanon.llm import language_id, line_dedup, packing, shingle_join, source_mixing
from sparseanon.llm.store import written

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: A language score below this rejects a document: no learned language stands out.
LEAST_SCORE = 0.5


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a language: a null text, one without a letter, or one whose language is in doubt.

    The predicted language becomes the row's lang. Repeated rows go the same way. Where no row has
    a lang nothing can be learned, and all rows go.
    """
    named = language_id.predicted_languages(docs, _tokenizer_assets.path("piece_bpe_32k.model"), carry=COLUMNS)
    kept = named.where((F.col("lang_pred") != language_id.UNDETERMINED) & (F.col("score") >= LEAST_SCORE))
    return kept.withColumn("lang", F.col("lang_pred")).select(*COLUMNS)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes out cross-site boilerplate lines; a document that nothing but boilerplate made up goes.

    Repeated rows, and rows of one doc_id and text, are cut alike; the smallest doc_id that holds a line keeps it.
    """
    cleaned = line_dedup.without_boilerplate(docs.select(*COLUMNS))
    emptied = (F.col("n_removed") > 0) & (F.trim("text") == "")
    n_chars = F.when(F.col("n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return cleaned.where(~F.coalesce(emptied, F.lit(False))).withColumn("n_chars", n_chars).select(*COLUMNS)


def duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each group of near copies, that with the smallest doc_id.

    Documents without a doc_id or without words belong to no group and stay. Of repeated rows one stays;
    rows of one doc_id with unlike texts stay each.
    """
    return shingle_join.one_of_each(docs.select(*COLUMNS))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Puts all documents in the order in which the sources' weights mix them; files hold that order, part by part.

    Repeated rows and rows of one doc_id are each placed.
    """
    ordered = source_mixing.mixed(docs.select(*COLUMNS))
    return ordered.repartitionByRange(F.col("position")).sortWithinPartitions("position").select(*COLUMNS)


def file_order(docs: DataFrame) -> Column | None:
    """A row's place in the order of the files' parts; None if ``docs`` isn't read from files."""
    name, row = F.col("_metadata.file_name"), F.col("_metadata.row_index")
    try:
        docs.select(name, row)
    except AnalysisException:
        return None
    part = F.coalesce(F.try_to_number(F.regexp_extract(name, r"part-(\d+)", 1), F.lit("9999999999")), F.lit(0))
    return F.shiftleft(part.cast("long"), 40) + row


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs all documents into sequences of at most 1024 tokens, in the order of the files that the mixing made.

    A sequence has documents of one run of that order, so that any stretch of sequences has the mix.
    Repeated rows and rows of one doc_id are each packed.
    """
    ranks, json = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.path("byte_bpe_50k.json")
    packed = packing.packed_documents(docs, ranks, json, place=file_order(docs))
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES = [
    ("language_id", language_stage),
    ("line_dedup", line_stage),
    ("shingle_join", duplicate_stage),
    ("source_mixing", mixing_stage),
    ("packing", packing_stage),
]

#: Language ID, mixing and packing are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = written(docs, f"stage-{name}")
    return docs
