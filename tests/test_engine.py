"""Whole engine: against enumeration by definition, edge cases, extensions, generator, streams, DuckDB."""

import os
import random

import pytest
from pyspark.sql import functions as F

from seqmine import naive
from seqmine.operators import extensions, miners
from seqmine.operators.litemsets import mine_litemsets
from seqmine.operators.sequences import build_positions, item_dictionary
from seqmine.plans.workloads import prepare_purchases
from seqmine.sources.generator import Planted, PlantedSource, generate
from seqmine.stats import describe_dataset, differences, linearity, normalise

DATA = "/root/testdata/sf0.001"


def by_definition(rows, minimum):
    customers = {}
    for c, t, i in rows:
        customers.setdefault(c, {}).setdefault(t, set()).add(i)
    large = naive.enumerate_large([[v[t] for t in sorted(v)] for v in customers.values()], minimum)
    return {"".join("(" + " ".join(sorted(e)) + ")" for e in s): large[s] for s in naive.maximal(large)}


@pytest.mark.parametrize("seed", [1, 2])
def test_against_enumeration(spark, seed):
    rnd = random.Random(seed)
    rows = [(c, t, rnd.choice("abcd")) for c in range(12) for t in range(rnd.randint(1, 4)) for _ in range(rnd.randint(1, 2))]
    df = spark.createDataFrame(rows, "cid long, t long, item string")
    p = prepare_purchases(df, 12, 4)
    expected = by_definition(rows, 4)
    for mine in (miners.mine_count_all, miners.mine_length_skip, miners.mine_stride_join):
        assert {r["pattern"]: r["support_count"] for r in mine(p.encoded, p.litemsets, p.min_count).patterns(p.litemsets, p.n).collect()} == expected


def test_edges(spark):
    kind = "cid long, t long, item string"
    empty = prepare_purchases(spark.createDataFrame([], kind), 0, 1)
    for mine in (miners.mine_count_all, miners.mine_length_skip, miners.mine_stride_join):
        assert mine(empty.encoded, empty.litemsets, 1).patterns(empty.litemsets, 1).collect() == []
    one = prepare_purchases(spark.createDataFrame([(1, 5, "a"), (1, 5, "a"), (1, 5, "b"), (1, None, "c"), (None, 1, "d")], kind), 1, 1.0)
    assert [r["pattern"] for r in miners.mine_count_all(one.encoded, one.litemsets, 1).patterns(one.litemsets, 1).collect()] == ["(a b)"]
    again = prepare_purchases(spark.createDataFrame([(1, 1, "a"), (1, 2, "a"), (2, 1, "b")], kind), 3, 1)
    answer = {r["pattern"]: r["support"] for r in miners.mine_length_skip(again.encoded, again.litemsets, 1).patterns(again.litemsets, 3).collect()}
    assert answer == {"(a)(a)": 0.333333, "(b)": 0.333333}


def test_litemset_routes(spark):
    rnd = random.Random(3)
    rows = [(c, t, rnd.choice("abcde")) for c in range(20) for t in range(3) for _ in range(3)]
    positions = build_positions(spark.createDataFrame(rows, "cid long, t long, item string")).cache()
    a, b = ({tuple(r["items"]): r["support"] for r in mine_litemsets(positions, 6, method=m).collect()} for m in ("levelwise", "fpgrowth"))
    assert a == b and any(len(k) > 1 for k in a)
    t = {tuple(r["items"]): r["support"] for r in mine_litemsets(positions, 6, unit="transaction").collect()}
    assert all(t[k] >= v for k, v in a.items())
    assert [r["iid"] for r in item_dictionary(positions, 1).orderBy("iid").collect()] == [1, 2, 3, 4, 5]


def test_taxonomy_and_constraints(spark):
    edges = spark.createDataFrame([("a", "x"), ("b", "x"), ("x", "top")], "child string, parent string")
    bought = spark.createDataFrame([(1, 1, "a"), (1, 2, "c"), (2, 1, "b"), (2, 2, "c")], "cid long, t long, item string")
    p = prepare_purchases(extensions.with_ancestors(bought, edges), 2, 2)
    found = {r["pattern"] for r in miners.mine_count_all(p.encoded, p.litemsets, 2).patterns(p.litemsets, 2).collect()}
    assert found == {"(top x)(c)"}
    closed = extensions.close_taxonomy(edges)
    kept = extensions.drop_redundant_sets(spark.createDataFrame([(["top", "x"],), (["c", "x"],)], "items array<string>"), closed)
    assert [r[0] for r in kept.collect()] == [["c", "x"]]
    assert extensions.restrict_items(bought, ["c"]).count() == 2


def test_gap_limits_keep_every_end(spark):
    """The earliest match breaks the upper limit, a later one does not."""
    bought = spark.createDataFrame([(1, 1, "a"), (1, 5, "a"), (1, 6, "b"), (2, 1, "a"), (2, 9, "b")], "cid long, t long, item string")
    p = prepare_purchases(bought, 2, 1)
    encoded_t = p.encoded.join(p.positions.select("cid", "pos", "t").distinct(), ["cid", "pos"])
    name = {r["lid"]: r["items"][0] for r in p.litemsets.rows}
    mined = extensions.mine_with_gaps(encoded_t, p.litemsets, 1, min_gap=1, max_gap=2)
    assert {"".join(name[x] for x in r["seq"]): r["support"] for r in mined.levels[2].df.collect()} == {"ab": 1}


def test_planted_sequences_are_found(spark):
    p = Planted(D=30, C=3, T=1, S=2, I=1, NS=2, NI=4, N=30, corruption=0.0, seed=4)
    df = generate(spark, p, 3)
    assert df.exceptAll(generate(spark, p, 2)).count() == 0  # the same customers however they are dealt
    data = prepare_purchases(df, p.D, 0.4)
    a, b = (m(data.encoded, data.litemsets, data.min_count).patterns(data.litemsets, p.D) for m in (miners.mine_count_all, miners.mine_stride_join))
    assert differences(a, b).count() == 0 and a.count() > 0
    spark.dataSource.register(PlantedSource)
    got = spark.read.format("planted_sequences").option("customers", "20").option("ns", "5").option("ni", "20").option("n", "50").load()
    assert describe_dataset(build_positions(got)).first()["customers"] <= 20


def test_measures(spark):
    runs = spark.createDataFrame([("a", "1", 1.0, 2.0), ("a", "1", 2.0, 4.0), ("a", "1", 3.0, 6.0)], "algorithm string, minsup string, size double, seconds double")
    fit = linearity(normalise(runs)).first()
    assert round(fit["slope"], 6) == 1.0 and round(fit["r2"], 6) == 1.0


@pytest.mark.skipif(not os.path.isdir(DATA), reason="needs the given tables")
def test_registered_queries_against_duckdb(spark):
    import duckdb

    from seqmine.plans.catalogue import ORACLES, QUERIES

    con = duckdb.connect()
    con.execute("SET timezone='UTC'")
    for t in "region nation customer supplier part orders lineitem events documents conversations labels".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{DATA}/{t}.parquet')")
    text = lambda rows: sorted(tuple("%.5f" % v if isinstance(v, float) else str(v) for v in r) for r in rows)
    for name in ("count_all_w7", "stride_join_w7", "litemsets_customer_type", "op_join_asof", "op_agg_cube", "stream_watch_list", "op_cogroup", "candidates_split_udtf", "op_map_functions", "stream_daily_updates", "stream_sessions", "length_skip_hundred_w7", "exp_passes_w7"):
        df = QUERIES[name](spark, DATA)
        columns = sorted(df.columns)
        assert text(df.select(columns).collect()) == text(con.execute(f"SELECT {', '.join(columns)} FROM ({ORACLES[name]})").fetchall()), name


def test_files_and_functions(spark, tmp_path):
    from seqmine.functions import udfs
    from seqmine.sources import files

    rows = spark.sql("SELECT CAST(1 AS BIGINT) AS cid, TIMESTAMP'2024-01-01 00:00:00' AS t, 'a' AS item UNION ALL SELECT 2, TIMESTAMP'2024-01-02 00:00:00', 'b'")
    for fmt in ("parquet", "orc", "csv", "json"):
        rows.write.format(fmt).save(f"{tmp_path}/{fmt}")
        assert files.read_purchases(spark, f"{tmp_path}/{fmt}", fmt).exceptAll(rows).count() == 0
    (tmp_path / "lines.txt").write_text("1\t2024-01-01 00:00:00\ta b\n2\t2024-01-02 00:00:00\tc\n")
    assert files.read_purchases(spark, f"{tmp_path}/lines.txt", "text").count() == 3
    large = spark.createDataFrame([(1, [1], 5), (2, [1, 2], 3)], "k int, seq array<int>, support long")
    files.write_large(large, f"{tmp_path}/large")
    assert spark.read.parquet(f"{tmp_path}/large").where("k = 2").count() == 1
    udfs.register(spark)
    got = spark.sql("SELECT pattern_length('(a b)(c)') AS n, contains_seq('(a b)(c)', '(b)(c)') AS yes, contains_seq('(a)', '(a)(a)') AS no").first()
    assert tuple(got) == (2, True, False)
    assert [r[0] for r in spark.sql("SELECT part FROM subsequences('(a)(b)(a)')").collect()] == ["(a)(a)", "(a)(b)", "(b)(a)"]
    assert spark.sql("SELECT longest_pattern(p) FROM VALUES ('(a)'), ('(a)(b)') AS t(p)").first()[0] == "(a)(b)"
