import random

import pytest

from relgraph.llm import jaccard_join
from relgraph.llm.components import components


def corpus(n: int) -> list[tuple[int, str | None]]:
    rng = random.Random(n)
    bases = [[f"w{rng.randint(0, 400)}" for _ in range(rng.randint(6, 90))] for _ in range(n // 6)]
    rows = [(1, None), (2, ""), (3, "one two"), (5, "one two"), (4, "one"), (6, "a b c d e")]
    for i in range(n):
        words = list(rng.choice(bases))
        for _ in range(rng.choice([0, 0, 1, 2, 5])):
            words[rng.randrange(len(words))] = f"x{rng.randint(0, 9)}"
        rows.append((10 + 3 * i, " ".join(words)))
    return rows


@pytest.mark.parametrize("block,large", [(256, 50_000), (4, 50_000), (4, 5)])
def test_equals_all_pairs(spark, monkeypatch, block, large):
    monkeypatch.setattr(jaccard_join, "BLOCK", block)
    rows = corpus(300)
    df = spark.createDataFrame([(i, t, 0) for i, t in rows], "doc_id long, text string, task int")
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in jaccard_join.similar_documents(df, large=large).collect()}
    assert got == jaccard_join.brute_force(rows)


def test_given_documents_equal_all_pairs(spark):
    df = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in jaccard_join.similar_documents(df).collect()}
    assert got == jaccard_join.brute_force([(r["doc_id"], r["text"]) for r in df.collect()])


def test_nulls_and_repeated_rows(spark):
    text = " ".join(f"w{i}" for i in range(30))
    df = spark.createDataFrame([(None, text), (7, text), (7, text), (8, text + " z")], "doc_id long, text string")
    got = sorted(((r["doc_id"] or 0), r["class_id"], r["n_links"]) for r in jaccard_join.similar_documents(df).collect())
    assert got == [(0, 7, 2), (7, 7, 2), (7, 7, 2), (8, 7, 2)]
    assert jaccard_join.similar_documents(df.where("false")).count() == 0


def test_null_and_shared_ids_with_different_texts(spark):
    text = lambda k: " ".join(f"w{k}x{i}" for i in range(40))
    for shared in (None, 1):
        df = spark.createDataFrame([(shared, text(1)), (shared, text(2)), (5, text(1) + " z"), (6, text(2) + " z"), (9, text(3))], "doc_id long, text string")
        got = [(r["doc_id"], r["class_id"], r["n_links"], r["copy_of"]) for r in jaccard_join.similar_documents(df).collect()]
        first = [shared or 5, shared or 6]
        assert sorted(got, key=str) == sorted([(shared, first[0], 1, shared), (shared, first[1], 1, shared), (5, first[0], 1, 5), (6, first[1], 1, 6), (9, 9, 0, 9)], key=str)


def test_depth_is_shortened_until_recall():
    assert jaccard_join.depth_for(0.8, 20, 6, 0.9999) == 4
    assert jaccard_join.depth_for(0.8, 20, 6, 0.9) == 6
    assert jaccard_join.depth_for(0.8, 1, 6, 0.99) == 1


def test_components_of_chains_and_stars(spark):
    rng = random.Random(1)
    pairs = [(i, i + 1) for i in range(100, 180)] + [(500, 500 + i) for i in range(1, 60)] + [(rng.randint(1000, 1100), rng.randint(1000, 1100)) for _ in range(70)]
    got = {r["id"]: r["label"] for r in components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    near: dict[int, set[int]] = {}
    for a, b in pairs:
        if a != b:
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
    for start in near:
        seen, queue = {start}, [start]
        while queue:
            for k in near[queue.pop()] - seen:
                seen.add(k)
                queue.append(k)
        assert got[start] == min(seen)
    assert set(got) == set(near)
