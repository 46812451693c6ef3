import hashlib
import random

import duckdb
import numpy as np
from relgraph import _tokenizer_assets as tokenizers
import pytest

from relgraph.llm import bpe_replay, chat_format, decontaminate, quality_ledger, queries, training_order, warc

parity = lambda n, x, y: "".join((x, y)[bin(i).count("1") % 2] for i in range(n))
RANKS = tokenizers.path("byte_bpe_multi_50k.tiktoken")


def test_quality_ledger_equals_sql(spark, tmp_path):
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()]
    rows += [(9001, None), (9002, ""), (9003, "a a a a a a a a a a a a"), (9004, "x\n x\nx\n\n \n x"), (9005, "é" * 9), (9007, "".join(f"{w}\n" for n in (1024, 2048) for w in (parity(n, "a", "b"), parity(n, "b", "a")))), (9006, "one two three four five " * 3), (9006, "one two three four five " * 3)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    df.write.parquet(str(tmp_path / "documents.parquet"))
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{tmp_path}/documents.parquet/*.parquet'")
    got = quality_ledger.verdicts(df)
    want = con.execute(queries.QUALITY_SQL)
    names = [d[0] for d in want.description]
    assert sorted(tuple(r[c] for c in names) for r in got.collect()) == sorted(want.fetchall())
    assert quality_ledger.verdicts(df.where("false")).count() == 0
    want = con.execute(queries.ABLATION_SQL)
    names = [d[0] for d in want.description]
    alone = quality_ledger.ablation(quality_ledger.stored_ledger(df), quality_ledger.POLICIES["v1"])
    assert sorted(tuple(r[c] for c in names) for r in alone.collect()) == sorted(want.fetchall())


def test_quality_policies_and_ablation(spark):
    df = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    book = quality_ledger.ledger(df).cache()
    policy = quality_ledger.POLICIES["v2"]
    masks = [r["failed"] for r in book.collect()]
    bits = {r.name: 1 << r.bit for r in quality_ledger.RULES}

    def rejected(mask, without=None):
        return any(mask & bits[n] for n in policy.reject if n != without) or sum(bool(mask & bits[n]) for n in policy.watch if n != without) > policy.tolerated

    assert quality_ledger.apply_policy(book, policy).where("kept").count() == sum(not rejected(m) for m in masks)
    for r in quality_ledger.ablation(book, policy).collect():
        assert r["fails"] == sum(bool(m & bits[r["rule"]]) for m in masks)
        assert r["kept_without"] == sum(rejected(m) and not rejected(m, r["rule"]) for m in masks)


def test_decontamination_equals_definition(spark):
    rng = random.Random(2)
    vocabulary = ["the", "train", "leaves", "with", "speed", "of", "and", "then", "stops,", "after", "some", "while", "again"]
    item = lambda: " ".join(rng.choice(vocabulary + ["12", "3.5 km", "Alice", "40 kg", "Bob"]) for _ in range(rng.randint(4, 25)))
    bench = [(i, item()) for i in range(25)] + [(30, None), (31, "a b c d e f")]
    swap = {"12": "77", "Alice": "Carol", "3.5": "9", "Bob": "Dan"}
    docs = [(1, None), (2, ""), (3, "z a b c d e f z")]
    for i in range(60):
        t = rng.choice(bench)[1] or ""
        if i % 3 == 0:
            t = " ".join(swap.get(w, w) for w in t.split(" "))
        if i % 7 == 0:
            t = t.replace("12", "5", 1)
        docs.append((10 + i, f"{item()} {t} {item()}"))
    d = spark.createDataFrame([(a, b, 1) for a, b in docs], "doc_id long, text string, at int")
    b = spark.createDataFrame(bench, "item_id long, text string")
    want = decontaminate.brute_force(docs, bench)
    assert {tuple(r)[:4] for r in decontaminate.leaks(d, b).collect()} == want and len(want) > 30
    assert decontaminate.leaks(d.where("false"), b).count() == 0 and decontaminate.leaks(d, b.where("false")).count() == 0


def test_decontamination_checks_slots(spark):
    b = spark.createDataFrame([(1, "so a man walks 12 steps and then walks 12 steps back home now")], "item_id long, text string")
    d = spark.createDataFrame([(1, "so a man walks 90 steps and then walks 90 steps back home now"), (2, "so a man walks 90 steps and then walks 91 steps back home now")], "doc_id long, text string")
    assert {r["doc_id"] for r in decontaminate.leaks(d, b).collect()} == {1}
    monkey = decontaminate.BROADCAST_BYTES
    try:
        decontaminate.BROADCAST_BYTES = 0
        assert {r["doc_id"] for r in decontaminate.leaks(d, b).collect()} == {1}
    finally:
        decontaminate.BROADCAST_BYTES = monkey


def test_decontamination_of_numbers_short_items_and_merged_values(spark):
    bench = [(1, "2 4 6 8 10 12 what comes next ?"), (2, "Alice Bob"), (3, "so 5 apples and 3 pears cost how much"), (4, "Alice walks to school"), (5, "yes"), (6, " ")]
    docs = [(1, "we ask 2 4 6 8 10 12 what comes next ? now"), (2, "we ask 1 4 6 8 10 12 what comes next ? now"), (3, "there was alice bob too"), (4, "there was Carol Dan too"), (5, "so 4 apples and 4 pears cost how much")]
    docs += [(6, "then Alice walks to school"), (7, "then Carol walks to school"), (8, "oh Yes"), (9, None)]
    b, d = spark.createDataFrame(bench, "item_id long, text string"), spark.createDataFrame(docs, "doc_id long, text string")
    want = {(1, 1, 1, 1), (3, 2, 1, 1), (5, 3, 1, 0), (6, 4, 1, 1), (8, 5, 1, 1)}
    assert {tuple(r)[:4] for r in decontaminate.leaks(d, b).collect()} == want == decontaminate.brute_force(docs, bench)
    monkey = decontaminate.BROADCAST_BYTES
    try:
        decontaminate.BROADCAST_BYTES = 0
        assert {tuple(r)[:4] for r in decontaminate.leaks(d, b).collect()} == want
    finally:
        decontaminate.BROADCAST_BYTES = monkey


def test_warc_round_trip(spark, tmp_path):
    rows = [(5, "http://www.Example.com:80/b?x=1#f", "<p>é</p>"), (3, "https://a.example.com/", "<p>é</p>"), (9, None, None), (8, "http://x.org/\r\ny", ""), (21, "http://[bad x\u2028\x85", "q"), (22, "http://u.org/a b\u2028c\x0bd", "r"), (None, "http://q.org", "<p>é</p>"), (3, "https://a.example.com/", "<p>é</p>"), (11, "http://example.com/b?x=1", "z" * 50_000)]
    df = spark.createDataFrame([(*r, "x") for r in rows], "page_id long, url string, html string, owner string")
    folder = f"file://{tmp_path}/archive"
    warc.write_archive(df, folder, file_bytes=400, block_lines=2)
    got = warc.read_archive(spark, folder).collect()
    html = {(p, u): (h or "").encode() for p, u, h in rows}
    assert len(got) == len(rows)
    for r in got:
        url = {None: None, "": None}.get(r["url"], r["url"])
        payload = next(v for (p, u), v in html.items() if p == r["page_id"] and (u or "").replace("\r", "%0D").replace("\n", "%0A") == (url or ""))
        assert r["payload_bytes"] == len(payload) and r["payload_digest"] == warc.digest_of(payload)
        first = {b"": 8, "<p>é</p>".encode(): 3}.get(payload, r["page_id"])
        assert (r["record_type"], r["refers_to"]) == (("response", None) if r["page_id"] == first else ("revisit", first))
        assert r["record_type"] == "revisit" or r["payload"] == payload
    looked_up = warc.lookup(spark, folder, df).collect()
    assert sorted(map(str, looked_up)) == sorted(map(str, got))
    assert [r["page_id"] for r in warc.lookup(spark, folder, df.where("page_id = 11"), payloads=False).orderBy("page_id").collect()] == [5, 11]
    index = warc.CaptureIndex(folder)
    assert {c["page_id"] for c in index.captures("https://example.com/b?x=1")} == {5, 11}
    assert [r["page_id"] for r in index.records("https://a.example.com/")] == [3, 3]
    assert index.captures("http://nowhere.org/") == []
    assert warc.url_key("http://www.Example.com:80/b?x=1#f") == "com,example)/b?x=1"
    warc.write_archive(df, f"{folder}-short", dedup_bytes=20)
    assert {r["page_id"]: r["record_type"] for r in warc.read_archive(spark, f"{folder}-short").collect()} == dict.fromkeys((5, 3, 9, 8, None, 11, 21, 22), "response")
    warc.write_archive(df.where("false"), f"{folder}-empty")
    assert warc.lookup(spark, f"{folder}-empty", df).count() == 0
    assert warc.read_archive(spark, f"{folder}-empty").count() == 0


def test_feistel_is_a_bijection():
    for n in (1, 2, 3, 17, 1000, 4097):
        f = training_order.Feistel(n, 5)
        slots = f.slot(np.arange(n))
        assert sorted(slots.tolist()) == list(range(n)) and (f.index(slots) == np.arange(n)).all()
    assert (training_order.Feistel(1000, 5).slot(np.arange(1000)) != training_order.Feistel(1000, 6).slot(np.arange(1000))).any()


def test_training_order_round_trip(spark, tmp_path):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text").union(spark.createDataFrame([(9001, None), (9002, "")], "doc_id long, text string"))
    folder = f"file://{tmp_path}/order"
    index = training_order.materialise(docs, folder, RANKS, tokenizers.PATTERN, length=64, shard_bytes=5000, pad=50256).collect()
    table = bpe_replay.MergeTable(RANKS, tokenizers.PATTERN)
    want = {r["doc_id"]: np.frombuffer(table.encode([r["text"]])[0], "<u4") for r in docs.collect()}
    by_slot = {r["slot"]: r for r in index}
    assert sorted(by_slot) == list(range(len(index))) and len(index) == sum(-(-len(x) // 64) for x in want.values())
    got: dict[int, dict[int, np.ndarray]] = {}
    for slot, ids in enumerate(training_order.read_slots(folder)):
        r = by_slot[slot]
        assert hashlib.sha256(ids.tobytes()).hexdigest() == r["ids_sha256"] and (ids[r["n_tokens"] :] == 50256).all()
        got.setdefault(r["doc_id"], {})[r["piece"]] = ids[: r["n_tokens"]]
    for d, ids in want.items():
        assert np.array_equal(np.concatenate([got[d][k] for k in sorted(got[d])]) if d in got else np.zeros(0), ids)
    late = list(training_order.read_slots(folder, start=100, count=50))
    assert len(late) == 50 and hashlib.sha256(late[0].tobytes()).hexdigest() == by_slot[100]["ids_sha256"]
    long = "word " * 40_000
    odd = spark.createDataFrame([(None, long), (2**62 + 1, "a b"), (2**62 + 1, "a b")], "doc_id long, text string")
    index = training_order.materialise(odd, f"{folder}-odd", RANKS, tokenizers.PATTERN, length=50_000).collect()
    assert sorted((r["doc_id"] or 0, r["n_tokens"]) for r in index) == [(0, len(table.encode([long])[0]) // 4), (2**62 + 1, 2), (2**62 + 1, 2)]
    empty = training_order.materialise(docs.where("false"), f"{folder}-empty", RANKS, tokenizers.PATTERN)
    assert empty.count() == 0


def test_training_order_ids_without_lookahead():
    """The pattern that the library gets has no lookahead, and the ids are those of the pattern as it is."""
    import tiktoken

    library = training_order.Library(RANKS, tokenizers.PATTERN)
    assert "(?!" in tokenizers.PATTERN and "(?!" not in library.library._pat_str
    whole = tiktoken.Encoding("whole", pat_str=tokenizers.PATTERN, mergeable_ranks=library.table.ranks, special_tokens={})
    rng = random.Random(6)
    parts = ["a", "foo", "'s", "12", "é", "漢字", "!", "--", "\n", "\t", "\r\n", "\xa0", "\x1c", "\x85", "\u2003", "\u3000", "x\u0301", *[" "] * 6]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randrange(14))) for _ in range(30_000)]
    assert all(np.array_equal(library.encode(t), whole.encode_to_numpy(t)) for t in texts)


def test_viterbi_is_the_best_path(spark):
    model = chat_format.fit(spark.read.parquet("/root/testdata/sf0.001/conversations.parquet"))
    rng = random.Random(4)
    for _ in range(30):
        symbols = [rng.randrange(chat_format.N_SYMBOLS) for _ in range(rng.randint(1, 5))]
        states = chat_format.viterbi(model, symbols)
        score = model.start[states[0]] + model.emit[states[0], symbols[0]] + sum(model.move[states[t - 1], states[t]] + model.emit[states[t], symbols[t]] for t in range(1, len(symbols)))
        assert score == pytest.approx(chat_format.brute_viterbi(model, symbols))


def test_emissions_are_counted(spark):
    turns = [(c, t, ("user", "assistant")[t % 2], "is it?\nmore" if t % 2 == 0 else "yes") for c in range(50) for t in range(4)]
    df = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")
    model = chat_format.fit(df)
    seen = np.zeros((6, chat_format.N_SYMBOLS))
    for r in chat_format.as_transcript(df).collect():
        for k, (symbol, *_) in enumerate(chat_format.lines_of(r["text"])):
            seen[2 * chat_format.ROLES.index(r["role"]) + (k > 0), symbol] += 1
    seen += 0.5
    assert np.allclose(model.emit, np.log(seen / seen.sum(axis=1, keepdims=True)), atol=1e-5)


def test_roles_are_recovered(spark):
    turns = spark.read.parquet("/root/testdata/sf0.01/conversations.parquet")
    parsed = chat_format.parse_transcripts(chat_format.as_transcript(turns), chat_format.fit(turns))
    want: dict[int, list] = {}
    for r in turns.orderBy("conv_id", "turn").collect():
        want.setdefault(r["conv_id"], []).append((r["role"], "\n".join(x for x in (r["text"] or "").split("\n") if x.strip())))
    right = total = 0
    for r in parsed.collect():
        total += 1
        right += [(t["role"], t["text"].strip()) for t in r["turns"]] == [(a, b.strip()) for a, b in want[r["conv_id"]]]
    assert total == len(want) and right / total >= 0.9


def test_odd_transcripts(spark):
    df = spark.createDataFrame([(1, 0, None, "x"), (1, 1, "", "x"), (2, 0, "Human: hi?\nthere\n\nAI: yes\n\n  no", "y"), (None, None, "Q: a\nA: b", "z"), (2, 0, "Human: hi?\nthere\n\nAI: yes\n\n  no", "y")], "conv_id long, turn long, text string, block string")
    model = chat_format.fit(spark.read.parquet("/root/testdata/sf0.001/conversations.parquet"))
    got = {r["conv_id"]: r for r in chat_format.parse_transcripts(df, model).collect()}
    assert got[1]["turns"] == [] and got[1]["rendered"] == ""
    assert [t["role"] for t in got[None]["turns"]] == ["user", "assistant"]
    assert got[2]["turns"][0]["text"] == "hi?\nthere"
    assert chat_format.parse_transcripts(df.where("false"), model).count() == 0


def test_long_conversations_are_decoded_whole(spark):
    """1500 pieces with sparse, repeated and null positions, cut into blocks of any size, give what one pass over the transcript gives."""
    rng = random.Random(8)
    said = ["User: is it so?", "Assistant: yes", "and so on", "", "what then?", "\nAI: no\n", "System: be brief", "plain words", "User:", None]
    rows = [(c, p, rng.choice(said)) for c in (1, 2, None) for p in [None, None, *(rng.choice((7, 1000, 1)) * k for k in range(1500))]] + [(5, 0, "User: hi")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, text string")
    model = chat_format.fit(spark.read.parquet("/root/testdata/sf0.001/conversations.parquet"))
    low = lambda x: (x is not None, x or 0)
    want = {}
    for c in (1, 2, None, 5):
        mine = sorted((r for r in rows if r[0] == c), key=lambda r: (low(r[1]), r[2] is not None, r[2] or ""))
        want[c] = chat_format.parse(model, "\n".join(r[2] or "" for r in mine))
    for size in (512, 3):
        got = chat_format.parse_transcripts(df, model, block_pieces=size).collect()
        assert len(got) == 4 and {r["conv_id"]: [(t["role"], t["text"]) for t in r["turns"]] for r in got} == want
        assert all(r["rendered"] == chat_format.render(want[r["conv_id"]]) for r in got)


def test_turns_after_the_512th_start_no_conversation(spark):
    whole = [(1, t, ("user", "assistant")[t % 2], "x") for t in range(2000)]
    got = chat_format.fit(spark.createDataFrame(whole, "conv_id long, turn long, role string, text string").repartition(5))
    assert got.start[2] - got.start[4] == pytest.approx(np.log(1.5 / 0.5), abs=1e-5)
