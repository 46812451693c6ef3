"""Chat formatting: a hidden Markov model over transcript lines recovers who speaks, then turns are rendered in one form.

Each line of a transcript gets one symbol from its speaker marker (none, or one for each role), whether a blank line precedes it,
and whether it ends in a question mark.  Hidden states are (role, begins a turn / goes on).  Viterbi finds the likeliest states; lines
group into turns, markers are cut off and the turns rendered canonically.

Transitions and emissions are counted from labelled conversations, written the way transcripts are, by one aggregation over all of them
(so many rows as there are pairs of states and symbols come to the driver from each partition), with additive smoothing.

A transcript is a sequence of pieces in order.  Pieces are sorted over all partitions and cut into blocks of ``BLOCK_PIECES`` pieces; a conversation
that is one block is decoded there.  The blocks of longer ones are joined exactly: each gives the best scores from any state to any state,
a scan over a conversation's blocks gives the scores each begins with, a second one from the end the state each ends in, and blocks are
decoded from those.  Log probabilities are multiples of 2**-20, so sums are exact and the cuts cannot change a result, not even a tie.

Defined results: a null or blank piece adds a blank line; pieces with equal position keep the order of their text, those without a position come first; a conversation
without any line has one row with no turns; an empty table gives an empty table; other columns play no part.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .shared import shared_folder

ROLES = ("system", "user", "assistant")
BLOCK_PIECES = 512
BLOCK_CHARS = 1 << 22
FORBIDDEN = -1e9
TURN = "array<struct<role:string,text:string>>"
PARSED = f"conv_id long, turns {TURN}, rendered string"
ARROW = {
    "long": pa.int64(), "boolean": pa.bool_(), "string": pa.string(), "array<long>": pa.list_(pa.int64()), "array<double>": pa.list_(pa.float64()), "array<boolean>": pa.list_(pa.bool_()),
    TURN: pa.list_(pa.struct([("role", pa.string()), ("text", pa.string())])),
}
#: Speaker markers at the start of a line, by role (fixed values).
MARKERS = {
    "system": ("System:", "### System:", "<|system|>", "[system]", "Context:"),
    "user": ("User:", "### Instruction:", "<|user|>", "[user]", "Human:", "Q:"),
    "assistant": ("Assistant:", "### Response:", "<|assistant|>", "[assistant]", "AI:", "A:"),
}
_MARKER = re.compile("|".join(f"(?P<{role}>{'|'.join(re.escape(m) for m in sorted(ms, key=len, reverse=True))})" for role, ms in MARKERS.items()), re.IGNORECASE)
N_SYMBOLS = 4 * 2 * 2


@dataclass(frozen=True)
class Model:
    """Log probabilities; states are 2 * role + (0 begins, 1 goes on)."""

    start: np.ndarray
    move: np.ndarray
    emit: np.ndarray


def allowed() -> np.ndarray:
    """A line that goes on keeps the role of the line before."""
    out = np.zeros((6, 6), bool)
    for r in range(3):
        out[2 * r, 2 * r + 1] = out[2 * r + 1, 2 * r + 1] = True
        for s in range(3):
            out[2 * r, 2 * s] = out[2 * r + 1, 2 * s] = True
    return out


def fit(labelled: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", smoothing: float = 0.5) -> Model:
    """Counts who begins, who follows whom, lines per turn, and the symbols of first and later lines over all labelled turns.

    Labelled turns have no markers, so their symbols are read from the turns as ``as_transcript`` writes them.
    """
    known = labelled.where(F.col(role).isin(*ROLES)).select(F.col(conv).alias("conv_id"), F.col(turn).alias("turn"), F.col(role).alias("role"), F.col(text).alias("text"))
    written = as_transcript(known).select("conv_id", "turn", "role", "text")
    kind = written.schema["conv_id"].dataType

    def symbols(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seen = [bytes(x[0] for x in lines_of(t)) for t in batch.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(seen, pa.binary())], ["conv_id", "turn", "role", "symbols"])

    rows = written.mapInArrow(symbols, f"conv_id {kind.simpleString()}, turn {written.schema['turn'].dataType.simpleString()}, role string, symbols binary")
    order = ["conv_id", "turn", "role", "symbols"]

    def followers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Counts of moves (role, last role) and emissions (role, first line or later, symbol); the partition's first row (edge 0) and its
        last (1) are joined to their neighbours later."""
        last, moves, emitted, more, edges, at = None, Counter(), Counter(), Counter(), [], TaskContext.get().partitionId()
        for batch in batches:
            for c, _, r, seen in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                if last is None:
                    edges.append((at, "edge", c, r, None, 0, 0))
                else:
                    moves[r, last[1] if last[0] == c else None] += 1
                more[r] += max(len(seen) - 1, 0)
                emitted.update((r, k > 0, x) for k, x in enumerate(seen))
                last = (c, r)
        if last is not None:
            edges.append((at, "edge", *last, None, 1, 0))
        out = edges + [(at, "move", None, r, before, 0, n) for (r, before), n in moves.items()] + [(at, "more", None, r, None, 0, n) for r, n in more.items()]
        out += [(at, "emit", None, r, None, 2 * x + later, n) for (r, later, x), n in emitted.items()]
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out, strict=True) if out else [[]] * 7, kinds, strict=True)], names)

    names = ["at", "what", "conv", "role", "last", "which", "n"]
    kinds = [pa.int64(), pa.string(), to_arrow_type(kind), pa.string(), pa.string(), pa.int64(), pa.int64()]
    schema = f"at long, what string, conv {kind.simpleString()}, role string, last string, which long, n long"
    found = [r.asDict() for r in rows.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(followers, schema).collect()]  # at most 113 rows of each partition
    place = {r: i for i, r in enumerate(ROLES)}
    begins, follow, turns, more = np.full(3, smoothing), np.full((3, 3), smoothing), np.full(3, smoothing), np.full(3, smoothing)
    emit = np.full((6, N_SYMBOLS), smoothing)

    def moved(role: str, last: str | None, n: int) -> None:
        turns[place[role]] += n
        if last is None:
            begins[place[role]] += n
        else:
            follow[place[last], place[role]] += n

    before = None
    for c in sorted((c for c in found if c["what"] == "edge"), key=lambda c: (c["at"], c["which"])):
        if c["which"] == 0:
            moved(c["role"], before["role"] if before and before["conv"] == c["conv"] else None, 1)
        before = c
    for c in found:
        if c["what"] == "move":
            moved(c["role"], c["last"], c["n"])
        elif c["what"] == "more":
            more[place[c["role"]]] += c["n"]
        elif c["what"] == "emit":
            emit[2 * place[c["role"]] + c["which"] % 2, c["which"] // 2] += c["n"]
    tiny = 1e-9
    start, move = np.full(6, tiny), np.full((6, 6), tiny)
    start[::2] = begins / begins.sum()
    stay = more / (turns + more)
    for r in range(3):
        for state in (2 * r, 2 * r + 1):
            move[state, 2 * r + 1] = stay[r]
            move[state, ::2] = (1 - stay[r]) * follow[r] / follow[r].sum()
    emit /= emit.sum(axis=1, keepdims=True)
    return Model(exact(np.log(start)), np.where(allowed(), exact(np.log(move)), FORBIDDEN), exact(np.log(emit)))


def exact(x: np.ndarray) -> np.ndarray:
    """Multiples of 2**-20: sums of up to 2**28 of them have no rounding, in whatever order they are added."""
    return np.round(x * (1 << 20)) / (1 << 20)


def transfer(model: Model, symbols: list[int]) -> np.ndarray:
    """[i, j]: score of the best way from state i before the symbols to state j at the last of them."""
    out = np.where(np.eye(6, dtype=bool), 0.0, FORBIDDEN)
    for s in symbols:
        out = (out[:, :, None] + model.move[None]).max(axis=1) + model.emit[:, s]
    return out


def trellis(model: Model, symbols: list[int], entry: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(back pointers, scores at the last symbol); ``entry``: scores before the first symbol, none at a transcript's start."""
    back = np.zeros((len(symbols), 6), np.int8)
    score = entry
    for t, s in enumerate(symbols):
        if score is None:
            score = model.start + model.emit[:, s]
            continue
        paths = score[:, None] + model.move
        back[t] = paths.argmax(axis=0)
        score = paths[back[t], np.arange(6)] + model.emit[:, s]
    return back, score


def trace(back: np.ndarray, state: int) -> tuple[list[int], int]:
    """(states that end in ``state``, the state before the first)."""
    states = []
    for pointers in back[::-1]:
        states.append(state)
        state = int(pointers[state])
    return states[::-1], state


def viterbi(model: Model, symbols: list[int]) -> list[int]:
    """The likeliest states; ties go to the lower state."""
    if not symbols:
        return []
    back, score = trellis(model, symbols)
    return trace(back, int(score.argmax()))[0]


def lines_of(text: str, blank: bool = True) -> list[tuple[int, str, str]]:
    """(symbol, line, line without its marker) of every line that is not blank; ``blank``: whether a blank line stands before the text."""
    out = []
    for line in text.split("\n"):
        if not line.strip():
            blank = True
            continue
        found = _MARKER.match(line.lstrip())
        rest = line.lstrip()[found.end() :].lstrip() if found else line
        marker = 0 if not found else 1 + ROLES.index(found.lastgroup)
        out.append((marker * 4 + blank * 2 + line.rstrip().endswith("?"), line, rest))
        blank = False
    return out


def spoken(lines: list[tuple[int, str, str]], states: list[int]) -> list[tuple[bool, str, str]]:
    """(begins, role, text) of each turn; only the first may go on from lines before."""
    turns: list[tuple[bool, str, list[str]]] = []
    for state, (symbol, line, rest) in zip(states, lines, strict=True):
        begins = state % 2 == 0
        said = rest if begins and symbol >= 4 else line
        if begins or not turns:
            turns.append((begins, ROLES[state // 2], [said] if said else []))
        else:
            turns[-1][2].append(said)
    return [(begins, role, "\n".join(x)) for begins, role, x in turns]


def parse(model: Model, text: str) -> list[tuple[str, str]]:
    """(role, text) turns of a transcript."""
    lines = lines_of(text)
    return [turn[1:] for turn in spoken(lines, viterbi(model, [x[0] for x in lines]))]


def render(turns: list[tuple[str, str]]) -> str:
    return "".join(f"<|{role}|>\n{text}\n<|end|>\n" for role, text in turns)


def parse_transcripts(pieces: DataFrame, model: Model, conv: str = "conv_id", order: str = "turn", text: str = "text", block_pieces: int | None = None) -> DataFrame:
    """(conv_id, turns, rendered): the turns of each conversation's transcript, its pieces joined by line breaks."""
    spark, size = pieces.sparkSession, block_pieces or BLOCK_PIECES
    folder = shared_folder(spark, "chat")
    kept = "conv_id long, seq long, whole boolean, text string, trailing boolean, lines long, moves array<double>"
    keys = ["conv_id", "place", "text", "tie"]  # the tie only spreads equal pieces over partitions
    rows = pieces.select(F.col(conv).cast("long").alias("conv_id"), F.col(order).cast("long").alias("place"), F.col(text).alias("text"), F.monotonically_increasing_id().alias("tie"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Blocks in order; one is whole when its conversation begins and ends inside this partition."""
        base, made, key, held, chars, split = TaskContext.get().partitionId() << 32, 0, None, [], 0, True
        ready: list[tuple] = []

        def close(whole):
            nonlocal made
            said = "\n".join(t or "" for t in held)
            trailing, n, moves = False, 0, []
            if not whole:
                ways = [[x[0] for x in lines_of(said, b)] for b in (False, True)]  # a blank line before the block or none
                trailing, n = not said.rsplit("\n", 1)[-1].strip(), len(ways[0])
                moves = np.stack([transfer(model, w) for w in ways]).ravel().tolist()
            ready.append((key[0], base + made, whole, said, trailing, n, moves))
            made += 1

        for batch in batches:
            for c, t in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True):
                if key != (c,):
                    if key is not None:
                        close(not split)
                    split = key is None  # the first conversation may have begun in the partition before
                    key, held, chars = (c,), [], 0
                elif len(held) >= size or chars >= BLOCK_CHARS:
                    close(False)
                    held, chars, split = [], 0, True
                held.append(t)
                chars += len(t or "")
                if len(ready) >= 500:
                    yield _batch(ready, kept)
                    ready.clear()
        if key is not None:
            close(False)  # it may go on in the next partition
        if ready:
            yield _batch(ready, kept)

    rows.repartitionByRange(*keys).sortWithinPartitions(*keys).mapInArrow(cut, kept).write.parquet(f"{folder}/blocks")
    blocks = spark.read.schema(kept).parquet(f"{folder}/blocks")

    def decode_whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [parse(model, t) for t in batch.column(1).to_pylist()]
            yield _batch([(c, _turns(x), render(x)) for c, x in zip(batch.column(0).to_pylist(), out, strict=True)], PARSED)

    alone = blocks.where("whole").select("conv_id", "text").mapInArrow(decode_whole, PARSED)

    entered = "seq long, blank boolean, entry array<double>"

    def forward(table: pa.Table) -> pa.Table:
        """What each block of a conversation begins with."""
        score, blank, out = None, True, []
        for r in table.sort_by("seq").to_pylist():
            out.append((r["seq"], blank, None if score is None else score.tolist()))
            if r["lines"]:
                ways = np.array(r["moves"]).reshape(2, 6, 6)[int(blank)]
                score = (score[:, None] + ways).max(axis=0) if score is not None else np.array(r["first"])[6 * blank : 6 * blank + 6]
            blank = r["trailing"]
        return pa.Table.from_batches([_batch(out, entered)])

    def starts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for r in batch.to_pylist():
                first = np.concatenate([trellis(model, [x[0] for x in lines_of(r["text"], b)])[1] for b in (False, True)]).tolist() if r["lines"] else []
                out.append((r["conv_id"], r["seq"], r["trailing"], r["lines"], r["moves"], first))
            yield _batch(out, summary)

    summary = "conv_id long, seq long, trailing boolean, lines long, moves array<double>, first array<double>"
    cuts = blocks.where("not whole")
    cuts.select("conv_id", "seq", "text", "trailing", "lines", "moves").mapInArrow(starts, summary).groupBy("conv_id").applyInArrow(forward, entered).write.parquet(f"{folder}/entries")
    entries = spark.read.schema(entered).parquet(f"{folder}/entries")
    opened = cuts.select("conv_id", "seq", "text").join(entries, "seq")

    ways_back = "conv_id long, seq long, best long, before array<long>"

    def pointers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for r in batch.to_pylist():
                back, score = trellis(model, [x[0] for x in lines_of(r["text"], r["blank"])], None if r["entry"] is None else np.array(r["entry"]))
                out.append((r["conv_id"], r["seq"], None if score is None else int(score.argmax()), [trace(back, s)[1] for s in range(6)]))
            yield _batch(out, ways_back)

    ended = "seq long, exit long"

    def backward(table: pa.Table) -> pa.Table:
        """The state each block of a conversation ends in."""
        state, out = None, []
        for r in table.sort_by([("seq", "descending")]).to_pylist():
            state = r["best"] if state is None else state
            out.append((r["seq"], state))
            state = None if state is None else r["before"][state]
        return pa.Table.from_batches([_batch(out, ended)])

    exits = opened.select("conv_id", "seq", "text", "blank", "entry").mapInArrow(pointers, ways_back).groupBy("conv_id").applyInArrow(backward, ended)
    parts = f"conv_id long, seq long, begins array<boolean>, turns {TURN}"

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for r in batch.to_pylist():
                lines = lines_of(r["text"], r["blank"])
                back, _ = trellis(model, [x[0] for x in lines], None if r["entry"] is None else np.array(r["entry"]))
                turns = spoken(lines, trace(back, r["exit"])[0])
                out.append((r["conv_id"], r["seq"], [t[0] for t in turns], _turns([t[1:] for t in turns])))
            yield _batch(out, parts)

    def together(table: pa.Table) -> pa.Table:
        turns: list[tuple[str, list[str]]] = []
        for r in table.select(["seq", "begins", "turns"]).sort_by("seq").to_pylist():
            for begins, t in zip(r["begins"], r["turns"], strict=True):
                if begins or not turns:
                    turns.append((t["role"], []))
                if t["text"]:
                    turns[-1][1].append(t["text"])
        done = [(role, "\n".join(x)) for role, x in turns]
        return pa.Table.from_batches([_batch([(table["conv_id"][0].as_py(), _turns(done), render(done))], PARSED)])

    joined = opened.join(exits, "seq").select("conv_id", "seq", "text", "blank", "entry", "exit").mapInArrow(decode, parts).groupBy("conv_id").applyInArrow(together, PARSED)
    return alone.unionByName(joined)


def _turns(turns: list[tuple[str, str]]) -> list[dict]:
    return [{"role": role, "text": text} for role, text in turns]


def _batch(rows: list[tuple], schema: str) -> pa.RecordBatch:
    fields = pa.schema([(name, ARROW[kind]) for name, kind in (x.split() for x in schema.split(", "))])
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True) if rows else [[]] * len(fields), fields, strict=True)], schema=fields)


def as_transcript(turns: DataFrame, unmarked_every: int = 7) -> DataFrame:
    """Turns written the way raw transcripts are: one of several marker styles for each conversation, some turns without a marker.

    (conv_id, turn, text, role where there is one); turns are set apart by a blank line.
    """
    style = F.pmod(F.xxhash64("conv_id"), F.lit(5)).cast("int")
    pick = lambda role: F.element_at(F.array(*[F.lit(m) for m in MARKERS[role][:5]]), style + 1)
    mark = F.when(F.col("role") == "system", pick("system")).when(F.col("role") == "user", pick("user")).when(F.col("role") == "assistant", pick("assistant")).otherwise(F.concat(F.col("role"), F.lit(":")))
    bare = (F.pmod(F.xxhash64("conv_id", "turn"), F.lit(unmarked_every)) == 0) & (F.col("turn") > 0)
    said = F.coalesce("text", F.lit(""))
    return turns.select("conv_id", "turn", F.concat(F.lit("\n"), F.when(bare | F.col("role").isNull(), said).otherwise(F.concat(mark, F.lit(" "), said))).alias("text"), "role")


def digest(parsed: DataFrame) -> DataFrame:
    return parsed.select("conv_id", F.size("turns").cast("long").alias("n_turns"), F.array_join(F.transform("turns", lambda t: F.substring(t["role"], 1, 1)), "").alias("roles"), F.sha2("rendered", 256).alias("rendered_sha256"))


def brute_viterbi(model: Model, symbols: list[int]) -> float:
    """Score of the best of all state sequences, for short inputs."""
    import itertools

    best = -np.inf
    for states in itertools.product(range(6), repeat=len(symbols)):
        score = model.start[states[0]] + model.emit[states[0], symbols[0]]
        for t in range(1, len(symbols)):
            score += model.move[states[t - 1], states[t]] + model.emit[states[t], symbols[t]]
        best = max(best, score)
    return best


def rendered_digest(turns: list[tuple[str, str]]) -> str:
    return hashlib.sha256(render(turns).encode()).hexdigest()
