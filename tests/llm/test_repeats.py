import random

import pytest

from relgraph.llm import census, substring_dedup, suffix_dedup


def shaken(seed: int, pieces: list[str], n: int) -> list[str | None]:
    rng = random.Random(seed)
    out: list[str | None] = [None, "", "x" * 60, " \t\n ", "é" * 30]
    for _ in range(n):
        out.append("".join(rng.choice(pieces) for _ in range(rng.randint(0, 5))))
    return out + out[6:9]


@pytest.mark.parametrize("chunk_bytes", [census.CHUNK_BYTES, (500, 500)])
@pytest.mark.parametrize("length", [3, 8, 20])
def test_suffix_dedup_equals_definition(spark, monkeypatch, chunk_bytes, length):
    rng = random.Random(length)
    pieces = ["".join(rng.choice("ab é") for _ in range(rng.randint(0, 50))) for _ in range(40)]
    texts = shaken(length, pieces, 70)
    monkeypatch.setattr(suffix_dedup, "layout", lambda d, t: census.layout(d, t, chunk_bytes))
    df = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, chunk int")
    got = {r[0]: tuple(r[1:]) for r in suffix_dedup.digest(suffix_dedup.remove_repeated_strings(df, length)).collect()}
    assert got == dict(enumerate(suffix_dedup.brute_force([(t or "").encode() for t in texts], length)))


@pytest.mark.parametrize("chunk_bytes", [census.CHUNK_BYTES, (500, 500)])
@pytest.mark.parametrize("window", [1, 4, 13])
def test_substring_dedup_equals_definition(spark, monkeypatch, chunk_bytes, window):
    rng = random.Random(window)
    pieces = [" ".join(rng.choice(["a", "b", "cé", "d d", "\n"]) for _ in range(rng.randint(0, 20))) + " " for _ in range(40)]
    texts = shaken(window, pieces, 90)
    rows = [(7 * i % 1009 - 300, t) for i, t in enumerate(texts)]
    monkeypatch.setattr(substring_dedup, "layout", lambda d, t: census.layout(d, t, chunk_bytes))
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, round string")
    got = {r[0]: tuple(r[1:]) for r in substring_dedup.digest(substring_dedup.remove_repeated_passages(df, window)).collect()}
    assert got == substring_dedup.brute_force(rows, window)


def test_repeat_operators_on_empty_and_null(spark):
    for rows in ([], [(None, None), (None, "a b")]):
        df = spark.createDataFrame(rows, "doc_id long, text string")
        assert suffix_dedup.remove_repeated_strings(df, 20).count() == len(rows)
        assert substring_dedup.remove_repeated_passages(df, 2).count() == len(rows)


def test_maximal_spans(spark):
    shared = " ".join(f"w{i}" for i in range(20))
    df = spark.createDataFrame([(1, shared), (2, f"x {shared} y"), (3, shared)], "doc_id long, text string")
    got = {r["doc_id"]: [tuple(s) for s in r["spans"]] for r in substring_dedup.remove_repeated_passages(df, 13).collect()}
    assert got == {1: [], 2: [(1, 20)], 3: [(0, 20)]}


def parity(n: int, x: str, y: str) -> str:
    """The bit-parity word, whose polynomial hashes modulo 2**64 equal those of its mirror image from 1,024 letters on."""
    return "".join((x, y)[bin(i).count("1") % 2] for i in range(n))


def test_built_collisions_are_told_apart(spark):
    rows = []
    for k, n in enumerate((256, 512, 1024, 2048, 4096)):
        head, tail = " ".join(f"h{k}x{i}" for i in range(6)), " ".join(f"t{k}x{i}" for i in range(6))
        rows += [(2 * k, f"{head} {parity(n, 'a', 'b')} {tail}"), (2 * k + 1, f"{head} {parity(n, 'b', 'a')} {tail}")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r[0]: tuple(r[1:]) for r in substring_dedup.digest(substring_dedup.remove_repeated_passages(df, 13)).collect()}
    assert got == substring_dedup.brute_force(rows, 13) and all(r[1] == 0 for r in got.values())
    got = {r[0]: tuple(r[1:]) for r in suffix_dedup.digest(suffix_dedup.remove_repeated_strings(df, 200)).collect()}
    assert got == dict(enumerate(suffix_dedup.brute_force([t.encode() for _, t in rows], 200)))


def test_texts_of_megabytes(spark):
    rng = random.Random(5)
    long = " ".join(str(rng.randrange(10**9)) for _ in range(200_000))
    rows = [(1, long), (2, "start " + long[:1_000_000]), (3, "x" * 2_000_000), (4, "x" * 199), (5, long[500_000:500_150])]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r[0]: tuple(r[1:]) for r in substring_dedup.digest(substring_dedup.remove_repeated_passages(df, 13)).collect()}
    assert got == substring_dedup.brute_force(rows, 13)
    got = {r["doc_id"]: (r["n_removed"], r["n_spans"]) for r in suffix_dedup.remove_repeated_strings(df, 200).collect()}
    assert got == {1: (1_000_000, 1), 2: (1_000_000, 1), 3: (2_000_000, 1), 4: (0, 0), 5: (0, 0)}
