"""Basket tables derived from the given tables. Each function takes (spark, sf_dir) and returns cells (tid, item)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import BasketSet, cells_of, from_cells, pairs_of
from ..store import written

#: Fixed values of the five-basket example: tid, ordinary items as bits in the given order, sensitive item.
EXAMPLE = (
    (1, "1010", "sens_b"),
    (2, "1010", ""),
    (3, "0101", "sens_a"),
    (4, "0110", ""),
    (5, "1011", ""),
)
EXAMPLE_ITEMS = ("wine", "strawberries", "meat", "cream")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def example(spark: SparkSession, sf_dir: str = "") -> BasketSet:
    """The example with its items in the given order, not by support. Sensitive ids: 101 and 102."""
    rows = [(t, [i + 1 for i, b in enumerate(bits) if b == "1"], {"sens_b": [102], "sens_a": [101], "": []}[s]) for t, bits, s in EXAMPLE]
    items = [(x, 0, False, i + 1, i + 1) for i, x in enumerate(EXAMPLE_ITEMS)] + [("sens_a", 1, True, 101, None), ("sens_b", 1, True, 102, None)]
    return BasketSet(
        spark.createDataFrame(items, "item string, support long, is_sensitive boolean, item_id int, rank int"),
        spark.createDataFrame(rows, "tid long, qid array<int>, sens array<int>"),
    )


def order_part(spark: SparkSession, sf_dir: str, made=cells_of) -> DataFrame:
    return made(table(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey")


def _by_part(spark: SparkSession, sf_dir: str, item: Column, made=cells_of) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), item.alias("item"))
    return made(lines.join(parts, "l_partkey"), "l_orderkey", "item")


def order_brand_size(spark: SparkSession, sf_dir: str, made=cells_of) -> DataFrame:
    return _by_part(spark, sf_dir, F.concat_ws("/", "p_brand", "p_size"), made)


def order_brand_type(spark: SparkSession, sf_dir: str, made=cells_of) -> DataFrame:
    return _by_part(spark, sf_dir, F.concat_ws("/", "p_brand", "p_type"), made)


def customer_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey")
    return cells_of(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(lines, "o_orderkey"), "o_custkey", "l_partkey")


def customer_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers with the priorities and states of their orders: few items, many baskets."""
    return cells_of(table(spark, sf_dir, "orders"), "o_custkey", F.concat_ws("/", "o_orderpriority", "o_orderstatus"))


def supplier_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers by nation and tens of their number; one in four has a planted item."""
    key = F.col("s_suppkey")
    planted_item = F.when(key % 20 < 5, F.concat(F.lit("!"), (key % 20).cast("string")))
    item = F.explode(F.array(F.concat(F.lit("nation/"), F.col("s_nationkey").cast("string")), F.concat(F.lit("tens/"), (F.floor(key / 10) % 10).cast("string")), planted_item))
    return cells_of(table(spark, sf_dir, "supplier").select("s_suppkey", item.alias("item")), "s_suppkey", "item")


def words_of(df: DataFrame, tid: str, text: str) -> DataFrame:
    return cells_of(df.select(tid, F.explode(F.regexp_extract_all(F.lower(text), F.lit("[a-z]+"), F.lit(0))).alias("w")), tid, "w")


def document_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return words_of(table(spark, sf_dir, "documents"), "doc_id", "text")


def user_days(spark: SparkSession, sf_dir: str, made=cells_of) -> DataFrame:
    k = F.floor(F.get_json_object("props", "$.k").cast("int") / 10)
    day = F.col("user_id") * 100 + F.dayofmonth("ts")
    return made(table(spark, sf_dir, "events").select(day.alias("t"), F.concat_ws("/", "event_type", k.cast("string")).alias("i")), "t", "i")


def common_words(spark: SparkSession, sf_dir: str, low: int = 10, high: int = 500) -> DataFrame:
    """Document words of middling support, with a planted sensitive item by language and doc_id."""
    cells = document_words(spark, sf_dir)
    fits = cells.groupBy("item").count().where(F.col("count").between(low, high)).select("item")
    k = F.when(F.col("lang") == "de", F.pmod("doc_id", F.lit(4))).when(F.col("lang") == "es", F.pmod("doc_id", F.lit(3))).when(F.col("lang") == "fr", F.pmod("doc_id", F.lit(4)))
    planted = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("tid"), F.concat(F.lit("!"), "lang", k.cast("string")).alias("item"), k.alias("k"), "lang")
    planted = planted.where("k is not null and not (lang = 'fr' and k = 3)").select("tid", "item")
    return cells.join(fits, "item").select("tid", "item").union(planted)


def planted_orders(spark: SparkSession, sf_dir: str, buckets: int = 20, m: int = 10) -> DataFrame:
    """Order baskets of brand/type items; those with two or more items of the first brands get a sensitive item by tid."""
    cells = written(order_brand_type(spark, sf_dir), "orders")
    first = cells.where(F.col("item").startswith("Brand#1")).groupBy("tid").count().where("count >= 2")
    chosen = first.where(F.pmod("tid", F.lit(buckets)) < m)
    return cells.union(chosen.select("tid", F.concat(F.lit("!"), F.pmod("tid", F.lit(buckets)).cast("string"))))


def planted() -> Column:
    """The condition that an item was planted."""
    return F.col("item").startswith("!")


def conversation_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return words_of(table(spark, sf_dir, "conversations"), "conv_id", "text")


def toxic_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    toxic = table(spark, sf_dir, "labels").where("toxic = 1").select(F.col("doc_id").alias("tid"), F.lit("!toxic").alias("item"))
    return document_words(spark, sf_dir).union(toxic)


def nation_trade(spark: SparkSession, sf_dir: str, least: int = 1) -> DataFrame:
    """Square table: (i, j) if customers of nation i bought from suppliers of nation j on at least ``least`` lines."""
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), F.col("l_suppkey").alias("s_suppkey"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("c_custkey"))
    customer, supplier = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    all_lines = lines.join(orders, "o_orderkey").join(customer, "c_custkey").join(supplier, "s_suppkey")
    counted = all_lines.groupBy(F.col("c_nationkey").cast("long").alias("i"), F.col("s_nationkey").cast("long").alias("j")).count()
    return counted.where(F.col("count") >= least).select("i", "j")


FIXTURES = {
    "F1": order_part, "F2": order_brand_size, "F3": order_brand_type, "F4": customer_part, "F5": document_words,
    "F6": user_days, "F7": common_words, "F8b": planted_orders, "F9": conversation_words, "F10": toxic_documents,
}


def fixture(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return FIXTURES[name](spark, sf_dir)


def repeated(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The fixture's cells as often as they come, for what takes each once itself (F1, F2, F3 and F6)."""
    return FIXTURES[name](spark, sf_dir, pairs_of)


def planted_set(spark: SparkSession, sf_dir: str, m: int = 10) -> BasketSet:
    return from_cells(written(planted_orders(spark, sf_dir, 20, m), "planted"), planted())


def read_basket_lines(spark: SparkSession, path: str) -> DataFrame:
    """Cells of text files with one basket a line, items apart by blanks; the tid is the line's hash with its file and place."""
    lines = spark.read.text(path).select("value", F.monotonically_increasing_id().alias("tid"))
    return cells_of(lines.select("tid", F.explode(F.split("value", " ")).alias("item")).where("item <> ''"), "tid", "item")


def write_basket_lines(baskets: DataFrame, path: str) -> None:
    """One line per basket: its ordinary items' ranks, apart by blanks."""
    baskets.select(F.array_join(F.transform("qid", lambda x: x.cast("string")), " ").alias("value")).write.text(path)


def replicated(cells: DataFrame, times: int) -> DataFrame:
    """``times`` copies of every basket under new tids, for scale-up runs."""
    span = F.lit(1 << 40)
    return cells.select((F.col("tid") + F.explode(F.sequence(F.lit(0), F.lit(times - 1))) * span).alias("tid"), "item")
