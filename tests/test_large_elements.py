"""Queries whose elements hold several items."""

import time

from seqmine.plans import catalogue
from seqmine.streaming.queries import EVENTS, re_mine


def brand_tables(spark, folder):
    """Twenty customers buy brands of makers 1 and 2 together and later one of maker 3; the brand itself varies."""
    parts = [(k, f"Brand#{maker}{k}") for k, maker in enumerate([1, 1, 2, 2, 3, 3], 1)]
    orders = [(2 * c + i, c, f"1995-01-0{i + 1}") for c in range(20) for i in range(2)]
    lines = [row for c in range(20) for row in ((2 * c, 1 + c % 2), (2 * c, 3 + c % 2), (2 * c + 1, 5 + c % 2))]
    spark.createDataFrame(parts, "p_partkey long, p_brand string").selectExpr("*", "'t' AS p_type").write.parquet(f"{folder}/part.parquet")
    spark.createDataFrame(orders, "o_orderkey long, o_custkey long, d string").selectExpr("o_orderkey", "o_custkey", "timestamp(d) AS o_orderdate").write.parquet(f"{folder}/orders.parquet")
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long").write.parquet(f"{folder}/lineitem.parquet")


def test_taxonomy_and_pairs_have_sets(spark, tmp_path):
    brand_tables(spark, str(tmp_path))
    got = {r["pattern"]: r["support_count"] for r in catalogue.QUERIES["taxonomy_patterns"](spark, str(tmp_path)).collect()}
    assert got == {"(Brand#1 Brand#2)(Brand#3)": 20}
    pairs = {r["pattern"]: r["support_count"] for r in catalogue._pairs("W4", "0.5")(spark, str(tmp_path)).collect()}
    assert pairs == {"(1)(5)": 10, "(3)(5)": 10, "(1 3)(5)": 10, "(2)(6)": 10, "(4)(6)": 10, "(2 4)(6)": 10}
    assert "s3 AS" in catalogue.ORACLES["pairs_partkey"]


def test_redundant_sets_are_left_out(spark, tmp_path):
    """Every customer buys the same brand, so brand and maker are both large, but not as one element."""
    spark.createDataFrame([(1, "Brand#11")], "p_partkey long, p_brand string").write.parquet(f"{tmp_path}/part.parquet")
    spark.createDataFrame([(c, c) for c in range(5)], "o_orderkey long, o_custkey long").selectExpr("*", "timestamp('1995-01-01') AS o_orderdate").write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame([(c, 1) for c in range(5)], "l_orderkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert {r["pattern"] for r in catalogue.QUERIES["taxonomy_patterns"](spark, str(tmp_path)).collect()} == {"(Brand#1)", "(Brand#11)"}


def test_re_mined_weeks_have_sets(spark, tmp_path):
    rows = [(10 * u + i, f"2024-01-0{d}", u, kind) for u in range(4) for i, (d, kind) in enumerate([(1, "click"), (2, "error"), (9, "purchase")])]
    spark.createDataFrame(rows, "event_id long, d string, user_id long, event_type string").selectExpr("event_id", "timestamp(d) AS ts", "user_id", "event_type", "0D AS value", "'' AS props").write.parquet(f"{tmp_path}/events.parquet")
    found = []
    stream = spark.readStream.schema(EVENTS).parquet(f"{tmp_path}/events.parquet")
    query = re_mine(spark, stream, "0.9", lambda patterns, epoch: found.extend(r["pattern"] for r in patterns.collect())).option("checkpointLocation", f"{tmp_path}/{time.time()}").trigger(availableNow=True).start()
    query.awaitTermination()
    assert found == ["(click error)(purchase)"]
