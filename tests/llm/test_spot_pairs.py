"""Near copies anywhere in the table, against a comparison of all pairs."""

import random

import pytest

from seqmine.llm import spot_pairs, spotsigs

KIND = "doc_id long, text string"


def all_alike(rows, threshold):
    made = spotsigs.SpotSigs()
    sets = [(i, made.signatures(t or "")) for i, t in rows]
    return {(a, b): spotsigs.likeness(x, y) for k, (a, x) in enumerate(sets) for b, y in sets[k + 1 :] if spotsigs.likeness(x, y) >= threshold}


@pytest.mark.parametrize("threshold", [0.3, 0.75, 1.0])
def test_pairs_against_all_comparisons(spark, threshold):
    rnd = random.Random(11)
    words = "the of and der la river stone bread house green walks sings light winter mountain letter glass".split()
    texts = ["", None, "of", "the the"]
    for _ in range(25):
        base = [rnd.choice(words) for _ in range(rnd.randint(3, 150))]
        for _ in range(rnd.randint(1, 5)):
            copy = list(base)
            for _ in range(rnd.randint(0, 1 + len(base) // 12)):
                copy[rnd.randrange(len(copy))] = rnd.choice(words)
            texts.append(" ".join(copy[: len(copy) - rnd.randint(0, len(copy) // 8)]))
    rnd.shuffle(texts)
    rows = list(enumerate(texts, 1))
    got = {(r["doc_id"], r["near_doc_id"]): r["likeness"] for r in spot_pairs.near_pairs(spark.createDataFrame(rows, KIND).repartition(3), threshold).collect()}
    expected = all_alike(rows, threshold)
    same = spotsigs.SpotSigs()
    first: dict = {}
    for i, t in rows:
        first.setdefault(same.signatures(t or "").tobytes(), i)
    head = {i: first[same.signatures(t or "").tobytes()] for i, t in rows}
    assert len(expected) > (20 if threshold < 1 else 5)
    assert got == {p: v for p, v in expected.items() if (head[p[1]] == p[0] if head[p[0]] == head[p[1]] else p == (head[p[0]], head[p[1]]))}
    spread = {(a, b) for a in head for b in head if a < b and (head[a] == head[b] or (head[a], head[b]) in got or (head[b], head[a]) in got)}
    assert spread == set(expected)


def test_pairs_edges(spark):
    rows = [(None, "the green river"), (7, "the green river"), (7, "the green river"), (2, "a tall house on the hill")]
    got = sorted((r["doc_id"], r["near_doc_id"] or -1, r["likeness"]) for r in spot_pairs.near_pairs(spark.createDataFrame(rows, KIND)).collect())
    assert got == [(7, -1, 1.0), (7, 7, 1.0)]
    assert spot_pairs.near_pairs(spark.createDataFrame([], KIND)).collect() == []
    with pytest.raises(ValueError):
        spot_pairs.near_pairs(spark.createDataFrame([], KIND), 0.0)
    assert set(spotsigs.size_bands(1000, 0.1)) & set(spotsigs.size_bands(10000, 0.1))
