import base64
import random

import numpy as np
from relgraph import _tokenizer_assets as tokenizers
import pytest
import sentencepiece
import tiktoken

from relgraph.llm import bpe_replay, token_counts

RANKS = tokenizers.path("byte_bpe_multi_50k.tiktoken")
PIECES = tokenizers.path("piece_bpe_32k.model")
ODD = ["", " ", "  a", "a  ", "\n\n b", "a\x1cb", "\x1c \x1d", "　x  ", "it's we'LL 'd''s", "<s> </s> <0x41> <|endoftext|>", "▁▁a ▁b", "\x00a", "😀 é̈ ​", "a" * 500, "    \t  def", "12345 ½ Ⅷ", "x\x85y  z "]


def texts(n: int) -> list[str]:
    rng = random.Random(n)
    alphabet = "ab cdé\n\t 1'\x85s xx  .,ñ中😀\x1c"
    return ODD + ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40))) for _ in range(n)]


def library():
    with open(RANKS, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=tokenizers.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_replay_equals_library_and_round_trips(spark):
    rows = [(i, t) for i, t in enumerate(texts(600))] + [(9999, None)]
    rows += [(20000 + r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = library()
    got = bpe_replay.encode(df, RANKS, tokenizers.PATTERN, decoded="decoded").collect()
    assert len(got) == len(rows)
    for r in got:
        assert np.frombuffer(r["ids"], "<u4").tolist() == want.encode_ordinary(r["text"] or "")
        assert bytes(r["decoded"]) == (r["text"] or "").encode()
    back = bpe_replay.decode(bpe_replay.encode(df, RANKS, tokenizers.PATTERN), RANKS, tokenizers.PATTERN, out="back")
    assert all((r["text"] or "") == r["back"] for r in back.collect())


def test_small_chunks_and_unknown_words_change_nothing(spark, monkeypatch):
    table, want = bpe_replay.MergeTable(RANKS, tokenizers.PATTERN), library()
    for t in texts(200):
        assert np.frombuffer(table.encode([t], {})[0], "<u4").tolist() == want.encode_ordinary(t)
    monkeypatch.setattr(bpe_replay, "BLOCK_CHARS", 60)
    blocks = bpe_replay.blocks
    monkeypatch.setattr(bpe_replay, "blocks", lambda column: blocks(column, 60))
    monkeypatch.setattr(bpe_replay, "CHUNK_CHARS", 300)
    monkeypatch.setattr(bpe_replay, "REPLAY_BYTES", 50)
    monkeypatch.setattr(bpe_replay, "BUCKET_BYTES", 2000)
    rows = list(enumerate(texts(400)))
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    for frame in (df, df.orderBy("text")):
        got = bpe_replay.encode(frame, RANKS, tokenizers.PATTERN).collect()
        assert {r["doc_id"]: np.frombuffer(r["ids"], "<u4").tolist() for r in got} == {i: want.encode_ordinary(t) for i, t in rows}


def test_long_texts_and_clashing_columns(spark):
    long = ["a" * 300_000 + " " + "ab " * 300_000, " " * 200_000 + "x", "=-" * 100_000 + "\n" * 50_000]
    df = spark.createDataFrame(list(enumerate(long)), "part long, text string")
    got = bpe_replay.encode(df, RANKS, tokenizers.PATTERN, decoded="decoded").collect()
    assert {r["part"]: bytes(r["decoded"]).decode() for r in got} == dict(enumerate(long))
    assert np.frombuffer(next(r["ids"] for r in got if r["part"] == 0), "<u4").tolist() == library().encode_ordinary(long[0])
    for clash in ("text", "Part"):
        with pytest.raises(ValueError, match="already"):
            bpe_replay.encode(df, RANKS, tokenizers.PATTERN, out=clash)


def test_pair_of_lower_rank_is_merged_first():
    """Ranks where a merge makes a pair that ranks below it."""
    table = bpe_replay.MergeTable(RANKS, tokenizers.PATTERN)
    base = {bytes([b]): b for b in range(256)} | {b"ab": 900, b"abc": 300, b"ca": 400}
    small = tiktoken.Encoding("small", pat_str=r"[a-z]+", mergeable_ranks=base, special_tokens={})
    table.ranks, table.spelling = base, [b""] * 901
    table.single = np.arange(256, dtype=np.int32)
    pairs = {(a, b): r for p, r in base.items() for i in range(1, len(p)) if (a := base.get(p[:i])) is not None and (b := base.get(p[i:])) is not None}
    table.pairs = bpe_replay.PairRanks(pairs)
    table.of_bytes = np.array([[pairs.get((a, b), -1) for b in range(256)] for a in range(256)], np.int32)
    rng = random.Random(3)
    words = ["".join(rng.choice("abc") for _ in range(rng.randint(1, 12))) for _ in range(300)]
    ids, counts = table.replay([w.encode() for w in words])
    assert [x.tolist() for x in np.split(ids, np.cumsum(counts)[:-1])] == [small.encode_ordinary(w) for w in words]


def test_counts_equal_library(spark):
    model = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    rows = [(i, t) for i, t in enumerate(texts(600))] + [(9999, None)]
    rows += [(20000 + r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r for r in token_counts.count_tokens(df, PIECES, limit=300).collect()}
    for i, t in rows:
        n = len(model.encode(t or ""))
        assert (got[i]["n_tokens"], got[i]["n_bytes"], got[i]["over_limit"]) == (n, len((t or "").encode()), n > 300)


def test_empty_tables(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert token_counts.count_tokens(df, PIECES).count() == 0
    assert bpe_replay.digest(df, RANKS, tokenizers.PATTERN).count() == 0
