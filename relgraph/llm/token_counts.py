"""Token counts of a piece vocabulary by heap-and-linked-list byte-pair merging; no ids are made.

Characters are linked symbols; a heap holds adjacent pairs whose joint spelling is a piece, lowest rank (best score) first and
leftmost among equals.  A pop joins two symbols, unless one of them has changed since, and offers the two pairs around the result.
The count is the number of symbols at the start less the number of merges; a character that is no piece itself falls back to its
UTF-8 bytes and is counted as so many symbols from the start.

White space becomes the marker U+2581 and one marker precedes the text.  No piece of such a vocabulary has the marker after another
character (checked on load), so runs "markers, then other characters" are merged alone, and a worker keeps the counts of up to ``MEMO``
runs.  Vocabularies without that property are merged text by text.

Defined results: a null or empty text has no tokens; special strings inside a text are ordinary characters; no truncation.
"""

from __future__ import annotations

import heapq
import re
from collections.abc import Iterator
from functools import partial

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .bpe_replay import blocks

MEMO = 1 << 20
MARK = "▁"
RUNS = re.compile(f"{MARK}+[^{MARK}]*|[^{MARK}]+")


class PieceRanks:
    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        ordinary = [i for i in range(model.get_piece_size()) if not (model.is_unknown(i) or model.is_control(i) or model.is_byte(i) or model.is_unused(i))]
        self.rank = {model.id_to_piece(i): (-model.get_score(i), i) for i in ordinary}
        self.bytes = any(model.is_byte(i) for i in range(model.get_piece_size()))
        self.separable = not any(MARK in p.lstrip(MARK) for p in self.rank)
        self.memo: dict[str, int] = {}

    def merge_count(self, run: str) -> int:
        rank = self.rank
        parts: list[str] = list(run)
        if run in rank and len(parts) == 1:
            return 1
        n = len(parts)
        count = sum(1 if c in rank or not self.bytes else len(c.encode()) for c in parts)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap: list[tuple] = []

        def offer(left: int, right: int) -> None:
            if left >= 0 and right < n:
                joint = parts[left] + parts[right]
                found = rank.get(joint)
                if found is not None:
                    heapq.heappush(heap, (found[0], left, right, joint))

        for i in range(n - 1):
            offer(i, i + 1)
        while heap:
            _, left, right, joint = heapq.heappop(heap)
            if not parts[left] or not parts[right] or after[left] != right or len(parts[left]) + len(parts[right]) != len(joint):
                continue
            parts[left], parts[right] = joint, ""
            after[left] = after[right]
            if after[left] < n:
                before[after[left]] = left
            count -= 1
            offer(before[left], left)
            offer(left, after[left])
        return count

    def count(self, text: str | None) -> int:
        if not text:
            return 0
        marked = MARK + text.replace(" ", MARK)
        if not self.separable:
            return self.merge_count(marked)
        total, memo = 0, self.memo
        for run in RUNS.findall(marked):
            n = memo.get(run)
            if n is None:
                if len(memo) >= MEMO:
                    memo.clear()
                n = memo[run] = self.merge_count(run)
            total += n
        return total


_RANKS: dict[str, PieceRanks] = {}


def piece_ranks(path: str) -> PieceRanks:
    if path not in _RANKS:
        _RANKS[path] = PieceRanks(path)
    return _RANKS[path]


def _count_batches(batches: Iterator[pa.RecordBatch], path: str, limit: int) -> Iterator[pa.RecordBatch]:
    ranks = piece_ranks(path)
    for batch in batches:
        for start, texts in blocks(batch.column(1)):
            counts = [ranks.count(t) for t in texts]
            sizes = [len(t.encode()) if t else 0 for t in texts]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(start, len(texts)), pa.array(sizes, pa.int64()), pa.array(counts, pa.int64()), pa.array([c > limit for c in counts])], ["doc_id", "n_bytes", "n_tokens", "over_limit"]
            )


def count_tokens(docs: DataFrame, path: str, limit: int = 4096, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit), one row for each row of ``docs``."""
    plain = docs.select(docs[doc_id].alias("doc_id"), docs[text].alias("text"))
    return plain.mapInArrow(partial(_count_batches, path=path, limit=limit), T.StructType([plain.schema["doc_id"], *T.StructType.fromDDL("n_bytes long, n_tokens long, over_limit boolean").fields]))
