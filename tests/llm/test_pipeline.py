"""The five stages in order, each on all its predecessor kept."""

import hashlib
import random
import re


def test_stages(spark, tmp_path):
    import corpus_pipeline

    from tests.llm.test_hashing_operators import brute_components, brute_repeats

    rnd = random.Random(9)
    vocabulary = ["".join(rnd.choice("abcdefghij") for _ in range(rnd.randint(2, 8))) for _ in range(400)]
    prose = lambda n=80: " ".join(rnd.choice(vocabulary) for _ in range(n))
    docs = [(k, "BUY NOW!! " * 30 if k % 6 == 0 else prose(), "en", "src", 1) for k in range(120)]
    base = docs[1][1]
    near = base.split()
    near[3] = "changed"
    passage = prose(70)  # in two documents that are no copies
    docs += [(300, prose() + " " + passage, "en", "s", 1), (301, passage + " " + prose(), "en", "s", 1)]
    docs += [(200, base, "en", "s", 1), (201, " ".join(near), "en", "s", 1), (202, None, None, None, None), (203, "", "en", "s", 0)]
    kinds = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame(docs, kinds).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(k, int(k % 6 != 0), 0) for k in range(120)] + [(k, 1, 0) for k in (200, 201, 300, 301)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    cur = spark.read.parquet(f"{tmp_path}/documents.parquet")
    seen = []
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, cur, str(tmp_path))
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == cur.columns
            path = f"{tmp_path}/{len(seen)}"
            out.write.parquet(path)
            cur = spark.read.parquet(path)
            seen.append({r["doc_id"]: r["text"] for r in cur.collect()})
    quality, exact, joined, cut = seen
    assert not any(k in quality for k in range(0, 120, 6)) and all(k in quality for k in range(120) if k % 6)
    assert 200 in quality
    assert 1 in exact and 200 not in exact and 201 in exact
    assert 201 not in joined and 1 in joined
    assert set(cut) == set(joined)
    first = {}
    for k in sorted(quality):
        first.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", quality[k] or ""), k)
    assert set(exact) == set(first.values())
    assert set(joined) == {k for k, (_, c) in brute_components(list(exact.items())).items() if k == c}
    removed = {r[0]: r for r in brute_repeats(list(joined.items()))}
    assert {k: hashlib.sha256((cut[k] or "").encode()).hexdigest() for k in cut} == {k: r[4] for k, r in removed.items()}
    assert any(r[2] for r in removed.values())
    assert {tuple(r) for r in corpus_pipeline.run(spark, str(tmp_path)).select("doc_id", "length").collect()} == {tuple(r) for r in out.select("doc_id", "length").collect()}
    assert {r["doc_id"] for r in out.collect()} == set(cut)


def test_stages_of_hard_tables(spark, tmp_path):
    """Empty tables, null ids, rows that repeat, and more columns whose names the operators use themselves."""
    import corpus_pipeline

    kinds = "doc_id long, text string, lang string, source string, n_chars long, key long, n long, `rep` long, dedup_sha string, repeats_row long"
    for rows in ([], [(1, "one text of some words", "en", "s", 5, 1, 2, 3, "x", 4)] * 2 + [(None, None, None, None, None, 1, 2, 3, "x", 4), (None, "one text of some words", "en", "s", 5, 1, 2, 3, "x", 4)]):
        folder = f"{tmp_path}/{len(rows)}"
        spark.createDataFrame(rows, kinds).write.parquet(f"{folder}/documents.parquet")
        spark.createDataFrame([(1, 1, 0), (1, 1, 0), (None, None, None)] if rows else [], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
        cur = spark.read.parquet(f"{folder}/documents.parquet")
        for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
            out = stage(spark, cur, folder)
            if k < 4:
                assert out.columns == cur.columns
                out.write.parquet(f"{folder}/{k}")
                cur = spark.read.parquet(f"{folder}/{k}")
        assert sorted(str(r["doc_id"]) for r in out.collect()) == (["1", "1", "None"] if rows else [])
