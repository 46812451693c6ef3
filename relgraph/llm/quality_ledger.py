"""Quality rules as a ledger of bit masks.

Every rule is evaluated once per document.  The ledger keeps the measurements and one 64-bit mask of failed rules; a policy is a
version, a set of rules that reject and a number of failures it tolerates among a second set.  Applying another policy, or asking
what each rule does alone, reads the ledger only: bit operations and one aggregation, never the text.

Measurements (words are runs of bytes other than space and 0x09-0x0D): ``n_words``, ``word_chars`` (code points in words),
``n_symbols`` (of # * $ % & | < >), ``n_lines`` (lines with a word), ``n_dup_lines`` (of those, equal to an earlier one),
``n_repeat_words`` (words in 5-word windows that occur twice or more in the text, first occurrence included), ``n_upper``
(ASCII capitals), ``n_bangs`` (exclamation marks) and ``n_stutter`` (words equal to the one before).

Defined results: a null text has no words and fails as an empty one; ties and repeated rows are judged alike, row by row; an empty
table gives an empty ledger; other columns of the input are dropped, so none can clash.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import shared_folder
from .textbytes import IS_SPACE, Slab, combine, slabs, span_hashes

WINDOW = 5
MEASURES = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "n_upper", "n_bangs", "n_stutter")
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True
_UPPER = np.zeros(256, bool)
_UPPER[ord("A") : ord("Z") + 1] = True


def measure(slab: Slab) -> dict[str, np.ndarray]:
    """The measurements of every document of a slab."""
    buf, off, bounds = slab.buf, slab.off, slab.word_bounds
    per_doc = lambda mask: np.diff(np.r_[0, np.cumsum(mask)][off])
    ink = ~IS_SPACE[buf]
    out = {
        "n_words": np.diff(bounds),
        "word_chars": per_doc(ink & ((buf & 0xC0) != 0x80)),
        "n_symbols": per_doc(_SYMBOL[buf]),
        "n_upper": per_doc(_UPPER[buf]),
        "n_bangs": per_doc(buf == ord("!")),
    }
    doc_of = slab.doc_of_word
    words = slab.word_hashes(31)
    stutter = np.r_[False, (words[1:] == words[:-1]) & (doc_of[1:] == doc_of[:-1])][: len(words)]
    out["n_stutter"] = np.diff(np.r_[0, np.cumsum(stutter)][bounds])
    grams = combine(words, WINDOW, 1)
    inside = np.flatnonzero(doc_of[: len(grams)] == doc_of[WINDOW - 1 :]) if len(grams) else np.zeros(0, np.int64)
    order = np.lexsort((grams[inside], doc_of[inside]))
    at = inside[order]
    same = (grams[at][1:] == grams[at][:-1]) & (doc_of[at][1:] == doc_of[at][:-1])
    repeated = at[np.r_[same, False] | np.r_[False, same]] if len(at) else at
    change = np.zeros(len(doc_of) + 1, np.int32)
    np.add.at(change, repeated, 1)
    np.add.at(change, repeated + WINDOW, -1)
    out["n_repeat_words"] = np.diff(np.r_[0, np.cumsum(np.cumsum(change[:-1]) > 0)][bounds])

    cut = np.unique(np.r_[np.flatnonzero(buf == 10) + 1, off])
    start, end = cut[:-1], cut[1:]
    end = end - (buf[end - 1] == 10) if len(end) else end
    filled = np.r_[0, np.cumsum(ink)]
    keep = filled[end] > filled[start] if len(end) else np.zeros(0, bool)
    start, end = start[keep], end[keep]
    home = np.searchsorted(off, start, side="right") - 1
    line = span_hashes(slab.eights, start, end, 31)
    order = np.lexsort((line, home))
    copy = (line[order][1:] == line[order][:-1]) & (home[order][1:] == home[order][:-1])
    out["n_lines"] = np.bincount(home, minlength=len(slab))
    out["n_dup_lines"] = np.bincount(home[order][1:][copy], minlength=len(slab)) if len(order) else np.zeros(len(slab), np.int64)
    return out


MEASURED = T.StructType([T.StructField(k, T.LongType()) for k in MEASURES])


def measured(docs: DataFrame, text: str = "text", out: str = "quality") -> DataFrame:
    """The rows of ``docs`` with a struct of measurements as a last column ``out``."""
    if out in docs.columns:
        raise ValueError(f"there is a column {out!r} already")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.schema.get_field_index(text)
            for slab in slabs(batch.column(at)):
                m = measure(slab)
                found = pa.StructArray.from_arrays([pa.array(m[k].astype(np.int64)) for k in MEASURES], list(MEASURES))
                part = batch.slice(slab.first_row, len(slab))
                yield pa.RecordBatch.from_arrays([*part.columns, found], [*part.schema.names, out])

    return docs.mapInArrow(work, T.StructType([*docs.schema.fields, T.StructField(out, MEASURED)]))


@dataclass(frozen=True)
class Rule:
    """Fails where ``fails`` holds; ``bit`` is its place in the mask and never changes once it is in a ledger."""

    name: str
    bit: int
    fails: str


RULES = (
    Rule("too_few_words", 0, "n_words < 10"),
    Rule("repeated_words", 1, "100 * n_repeat_words > 20 * n_words"),
    Rule("symbol_heavy", 2, "10 * n_symbols > n_words"),
    Rule("repeated_lines", 3, "10 * n_dup_lines > 3 * n_lines"),
    Rule("word_length", 4, "word_chars < 2 * n_words OR word_chars > 15 * n_words"),
    Rule("shouting", 5, "2 * n_upper > word_chars"),
    Rule("exclaiming", 6, "4 * n_bangs > n_words"),
    Rule("too_many_words", 7, "n_words > 1000000"),
    Rule("stutter", 8, "2 * n_stutter > n_words"),
)


@dataclass(frozen=True)
class Policy:
    """Rejects on any of ``reject``, or on more than ``tolerated`` of ``watch``."""

    version: str
    reject: tuple[str, ...]
    watch: tuple[str, ...] = ()
    tolerated: int = 0


POLICIES = {
    "base": Policy("base", ("too_few_words", "repeated_words")),
    "v1": Policy("v1", ("too_few_words", "repeated_words", "symbol_heavy", "word_length", "shouting", "exclaiming", "stutter")),
    "v2": Policy("v2", ("too_few_words", "repeated_words", "symbol_heavy"), ("repeated_lines", "word_length", "shouting", "exclaiming", "too_many_words", "stutter"), 1),
}
PRODUCTION = "v1"


def failures(rules: tuple[Rule, ...] = RULES) -> Column:
    """The mask of failed rules, from columns of measurements."""
    bits = [F.when(F.expr(r.fails), F.lit(1 << r.bit)).otherwise(F.lit(0)).cast("long") for r in rules]
    return reduce(Column.bitwiseOR, bits)


def ledger(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(doc_id, measurements, failed): ``failed`` has the bit of every failed rule."""
    plain = docs.select(docs[doc_id].alias("doc_id"), docs[text].alias("text"))
    return measured(plain).select("doc_id", "quality.*").withColumn("failed", failures(rules))


def bits_of(names: tuple[str, ...], rules: tuple[Rule, ...] = RULES) -> int:
    known = {r.name: 1 << r.bit for r in rules}
    return sum(known[n] for n in set(names))


def rejects(policy: Policy, failed: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    hard = failed.bitwiseAND(F.lit(bits_of(policy.reject, rules))) != 0
    return hard | (F.bit_count(failed.bitwiseAND(F.lit(bits_of(policy.watch, rules)))) > policy.tolerated) if policy.watch else hard


def apply_policy(book: DataFrame, policy: Policy, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    return book.withColumn("policy", F.lit(policy.version)).withColumn("kept", ~rejects(policy, F.col("failed"), rules))


def keep_passing(docs: DataFrame, policy: Policy, text: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The rows of ``docs`` that pass both the base rules and the policy, with their columns unchanged."""
    name = "quality" if "quality" not in docs.columns else "quality_" + "_".join(docs.columns)
    inside = tuple(Rule(r.name, r.bit, re.sub(r"\bn_\w+|\bword_chars\b", lambda m: f"`{name}`.{m[0]}", r.fails)) for r in rules)
    failed = failures(inside)
    return measured(docs, text, name).where(~rejects(POLICIES["base"], failed, inside) & ~rejects(policy, failed, inside)).drop(name)


def ablation(book: DataFrame, policy: Policy, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """What each rule of a policy does: documents that fail it, that nothing else rejects, and that are kept without it.

    One pass that groups by mask (at most 2**rules groups, combined before the shuffle), then arithmetic on the masks.
    """
    masks = book.groupBy("failed").agg(F.count(F.lit(1)).alias("n"), F.sum("n_words").alias("words"))
    names = [n for n in (*policy.reject, *policy.watch)]
    used = F.col("failed").bitwiseAND(F.lit(bits_of(policy.reject + policy.watch, rules)))
    out = []
    for name in names:
        less = Policy(policy.version, tuple(n for n in policy.reject if n != name), tuple(n for n in policy.watch if n != name), policy.tolerated)
        bit = F.lit(bits_of((name,), rules))
        gained = rejects(policy, F.col("failed"), rules) & ~rejects(less, F.col("failed"), rules)
        total = lambda cond, what: F.coalesce(F.sum(F.when(cond, F.col(what))), F.lit(0))
        out += [F.struct(F.lit(name).alias("rule"), total(F.col("failed").bitwiseAND(bit) != 0, "n").alias("fails"), total(used == bit, "n").alias("fails_alone"), total(gained, "n").alias("kept_without"), total(gained, "words").alias("words_without"))]
    return masks.agg(F.array(*out).alias("rules")).select(F.explode("rules").alias("r")).select("r.*")


def stored_ledger(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The ledger as a written table in the shared folder: policies and ablations read it and never the text."""
    spark = docs.sparkSession
    book, folder = ledger(docs, rules=rules), shared_folder(spark, "ledger")
    book.write.parquet(f"{folder}/ledger")
    return spark.read.schema(book.schema).parquet(f"{folder}/ledger")


def sole_reason(policy: Policy, failed: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    """The bit of the only rejecting rule of a policy that a document fails, 0 where there are none or several: what lifting it alone would keep."""
    hit = failed.bitwiseAND(F.lit(bits_of(policy.reject, rules)))
    return F.when(F.bit_count(hit) == 1, hit).otherwise(F.lit(0).cast("long"))


def verdicts(docs: DataFrame, policy: Policy | None = None) -> DataFrame:
    """The contract's columns from the stored ledger: measurements, base verdict, the verdicts of the production policy and of the next
    version, and the rule that alone decided."""
    policy = policy or POLICIES[PRODUCTION]
    book = apply_policy(stored_ledger(docs), policy)
    failed = F.col("failed")
    base = rejects(POLICIES["base"], failed)
    return book.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base.alias("base_failed"), (~base & F.col("kept")).alias("kept"), "failed",
        (~base & ~rejects(POLICIES["v2"], failed)).alias("kept_v2"), sole_reason(policy, failed).alias("sole_reason"),
    )
