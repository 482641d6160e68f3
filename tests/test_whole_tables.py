"""Queries over whole tables: what a cut of the input would lose."""

from collections import Counter
from itertools import combinations

import duckdb

from seqmine.plans import relational


def small_orders(spark, folder):
    """Two transactions of one customer (the second spread over two orders), one of another; parts beyond 20."""
    orders = [(1, 7, "1995-01-02"), (2, 7, "1995-02-03"), (3, 7, "1995-02-03"), (4, 8, "1995-01-02")]
    lines = [(1, 3), (1, 25), (1, 40), (2, 25), (3, 40), (3, 40), (4, 19), (4, 900)]
    spark.createDataFrame(orders, "o_orderkey long, o_custkey long, d string").selectExpr("o_orderkey", "o_custkey", "timestamp(d) AS o_orderdate").write.parquet(f"{folder}/orders.parquet")
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long").write.parquet(f"{folder}/lineitem.parquet")
    spark.createDataFrame([(3,)], "p_partkey long").write.parquet(f"{folder}/part.parquet")
    where = {o: (c, d) for o, c, d in orders}
    baskets: dict = {}
    for o, part in lines:
        baskets.setdefault(where[o], []).append(part)
    return Counter(tuple(sorted(p)) for b in baskets.values() for p in combinations(b, 2) if p[0] != p[1])


def test_self_pairs_of_all_parts(spark, tmp_path):
    expected = small_orders(spark, str(tmp_path))
    got = {(r["a"], r["b"]): r["n"] for r in relational.queries()["op_join_self_pairs"](spark, str(tmp_path)).collect()}
    assert got == dict(expected) and got[(25, 40)] == 3
    con = duckdb.connect()
    for t in ("orders", "lineitem"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet/*.parquet'")
    assert {(a, b): n for a, b, n in con.sql(relational.oracles()["op_join_self_pairs"]).fetchall()} == got


def test_projections_and_explode_of_all_rows(spark, tmp_path):
    lines = "l_orderkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double"
    spark.createDataFrame([(1, 1, 3.0, 100.0, 0.1, 0.05), (1, 2, 20.0, 100.0, 0.1, 0.05), (2, 1, 46.0, 100.0, 0.1, 0.05)], lines).write.parquet(f"{tmp_path}/lineitem.parquet")
    spark.createDataFrame([(1, 1, "a b"), (1, 2, "c"), (2, 3, "d e")], "conv_id long, turn long, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    con, run = duckdb.connect(), relational.queries()
    for t in ("lineitem", "conversations"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet/*.parquet'")
    for name, rows in (("op_projection_cast", 3), ("op_math_functions", 3), ("op_lateral", 5)):
        got = sorted(tuple(r) for r in run[name](spark, str(tmp_path)).collect())
        assert len(got) == rows and got == sorted(con.sql(relational.oracles()[name]).fetchall())
