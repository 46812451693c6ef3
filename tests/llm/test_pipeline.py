import base64

import corpus_pipeline
import numpy as np
from relgraph import _tokenizer_assets as tokenizers
import tiktoken

from relgraph.llm import decontaminate, jaccard_join, suffix_dedup


def test_pipeline_equals_brute_force(spark):
    """Stage by stage on the smallest tables, with brute-force versions of the four stages after the first."""
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r["doc_id"]: r for r in corpus_pipeline.run(spark, sf).collect()}
    passed = [(r["doc_id"], r["text"]) for r in corpus_pipeline.quality_rules(spark, docs, sf).collect()]
    classes = jaccard_join.brute_force(passed)
    passed = [(i, t) for i, t in passed if classes[i][0] == i]
    texts = [t.encode() for _, t in passed]
    seen: dict[bytes, int] = {}
    for t in texts:
        for i in range(len(t) - 199):
            seen[t[i : i + 200]] = seen.get(t[i : i + 200], 0) + 1
    cut = []
    for (d, _), t in zip(passed, texts, strict=True):
        gone = np.zeros(len(t), bool)
        for i in range(len(t) - 199):
            if seen[t[i : i + 200]] > 1:
                gone[i : i + 200] = True
        cut.append((d, np.frombuffer(t, np.uint8)[~gone].tobytes().decode("utf-8", "ignore")))
    bench = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    bad = {d for d, *_ in decontaminate.brute_force(cut, bench)}
    want = {d: t for d, t in cut if d not in bad}
    assert bad and set(got) == set(want)
    with open(tokenizers.path("byte_bpe_multi_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    library = tiktoken.Encoding("own", pat_str=tokenizers.PATTERN, mergeable_ranks=ranks, special_tokens={})
    for d, t in want.items():
        r = got[d]
        assert r["text"] == t and r["n_chars"] == len(t) and bytes(r["decoded"]) == t.encode()
        assert np.frombuffer(r["ids"], "<u4").tolist() == library.encode_ordinary(t)
    assert suffix_dedup.brute_force([b"ab"], 3) == suffix_dedup.brute_force([b"ab"], 4)


def test_stages_keep_columns_and_take_odd_rows(spark):
    df = spark.createDataFrame([(None, None, None, None, None), (1, "", "en", None, 0), (2, "a b", None, "s", 3), (2, "a b", None, "s", 3)], "doc_id long, text string, lang string, source string, n_chars long")
    for frame in (df, df.where("false")):
        for name, stage in corpus_pipeline.STAGES[:-1]:
            out = stage(spark, frame, "/root/testdata/sf0.001")
            assert sorted(out.columns) == sorted(corpus_pipeline.COLUMNS), name
            out.collect()
        assert corpus_pipeline.byte_bpe(spark, frame, "").count() == frame.count()


def test_near_copies_keep_one_row_of_each_class(spark):
    text = lambda seed: " ".join(f"w{seed}x{i}" for i in range(60))
    near = lambda seed: text(seed) + " end"
    rows = [(1, text(1)), (1, text(1)), (2, text(2)), (3, near(2)), (3, text(3)), (None, text(4)), (None, near(4)), (None, near(2)), (7, text(5)), (6, near(5)), (8, ""), (9, None)]
    df = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    out = corpus_pipeline.ngram_jaccard(spark, df, "")
    got = [(r["doc_id"], r["text"]) for r in out.collect()]
    alone = [x for x in got if x[0] is None]
    assert len(alone) == 1 and alone[0][1] in (text(4), near(4))
    assert sorted((x for x in got if x[0] is not None), key=str) == sorted([(1, text(1)), (2, text(2)), (3, text(3)), (6, near(5)), (8, ""), (9, None)], key=str)
    cut = {(r["doc_id"], r["text"]) for r in corpus_pipeline.suffix_array(spark, out, "").collect()}
    assert (1, text(1)) in cut
