import random

from pyspark.sql import functions as F

from sparseanon.functions import baskets as B
from sparseanon.operators import band, measure, order


def decoded(ranks, width):
    out, parity = [], 0
    for j in range(1, width + 1):
        parity ^= j in ranks
        out.append(str(parity))
    return "".join(out)


def test_gray_key_orders_like_dense_words(spark):
    rng = random.Random(4)
    rows = [(t, sorted(rng.sample(range(1, 13), rng.randint(0, 7)))) for t in range(400)]
    df = spark.createDataFrame([(t, q, []) for t, q in rows], "tid long, qid array<int>, sens array<int>")
    got = [r["tid"] for r in order.order_gray(df).orderBy("pos").collect()]
    assert got == [t for t, q in sorted(rows, key=lambda r: (decoded(set(r[1]), 12), r[0]))]


def test_codes_invert_and_differ_in_one_bit(spark):
    df = spark.range(1 << 10).select("id", B.gray_encode(F.col("id")).alias("g"))
    assert df.where(B.gray_decode(F.col("g")) != F.col("id")).count() == 0
    codes = [r["g"] for r in df.orderBy("id").collect()]
    assert all(bin(a ^ b).count("1") == 1 for a, b in zip(codes, [*codes[1:], codes[0]], strict=True))


def test_positions_are_dense(spark):
    df = spark.range(1000).repartition(9)
    got = sorted(r["pos"] for r in order.with_position(df, [F.desc("id")]).collect())
    assert got == list(range(1000))


def test_band_of_shuffled_path_is_narrow(spark):
    rng = random.Random(2)
    names = list(range(40))
    rng.shuffle(names)
    edges = spark.createDataFrame([(names[i], names[i + 1]) for i in range(39)], "i long, j long")
    got = band.order_band_square(edges)
    assert got.count() == 40
    both = edges.select(F.col("i").alias("a"), F.col("j").alias("b"))
    assert measure.graph_bandwidth(both, got).first()[0] == 1


def test_band_covers_disconnected_and_empty(spark):
    rows = [(1, [1], []), (2, [1], []), (3, [2], []), (4, [2], []), (5, [], [9])]
    df = spark.createDataFrame(rows, "tid long, qid array<int>, sens array<int>")
    got = {r["tid"]: r["pos"] for r in band.order_band(df).collect()}
    assert sorted(got.values()) == [0, 1, 2, 3, 4] and got[5] == 4


def test_dictionary_scan_reads_two_columns(spark, tiny):
    from sparseanon.sources import fixtures as X

    plan = X.order_part(spark, tiny)._jdf.queryExecution().executedPlan().toString()
    assert "l_extendedprice" not in plan and "l_partkey" in plan
