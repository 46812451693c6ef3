"""Benchmark decontamination by template canonicalisation, in DataFrame functions only.

Numbers, units after numbers and names (capitalised words inside a sentence) become typed placeholders, the rest is lower case; a
white-space word of the text stays one word of the template, so both arrays stay aligned.  Windows of ``window`` template words of the
documents are hash-joined to those of the benchmark, then compared word by word, and the values behind equal placeholders are checked:
a match needs one value of the document for each of the benchmark's (two of them may become equal).  That catches a question asked again with
other numbers or names, and leaves a text alone that only has the shape of one.  Windows of the words themselves, in lower case, are hash-joined
besides, whatever they hold: a verbatim copy is found where its template differs (a name that begins the item) or says too little (mostly numbers).

The benchmark side is broadcast while its windows have at most ``BROADCAST_BYTES`` (added up first) and shuffled beyond that.  Document
windows are never written: generation, hash and probe are one code-generated stage.

Defined results: null texts have no windows; items shorter than the window match by all their words; with other values they match from
``SHORTEST`` words on, and only windows with at least half their words outside placeholders; items without words match nothing; repeated rows of an id count once; empty tables give no matches; other
columns play no part.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WINDOW = 10
SHORTEST = 5
BROADCAST_BYTES = 64 << 20
SPACE = r"[\x20\x09-\x0D]+"
#: Units of measure that may follow a number (fixed values).
UNITS = "kg|mg|g|km|cm|mm|m|mi|miles?|meters?|metres?|feet|ft|inches|l|ml|liters?|litres?|hours?|hrs?|minutes?|mins?|seconds?|secs?|days?|weeks?|months?|years?|dollars?|cents?|euros?|pounds?|usd|eur|percent|%"
NUMBER, UNIT, NAME = "<num>", "<unit>", "<name>"


def template(text: Column) -> Column:
    """The text with typed placeholders; as many white-space words as before."""
    named = F.regexp_replace(text, r"(?<=[\p{Ll}\d,;] )\p{Lu}\p{Ll}+", NAME)
    numbered = F.regexp_replace(named, r"(?<![\p{L}\d])\d+(?:[.,:/]\d+)*", NUMBER)
    return F.lower(F.regexp_replace(numbered, rf"(?i)({NUMBER} ?)(?:{UNITS})(?![\p{{L}}\d])", f"$1{UNIT}"))


def words(text: Column) -> Column:
    return F.filter(F.split(text, SPACE), lambda w: w != "")


def _tokens(rows: DataFrame, key: str, text: str) -> DataFrame:
    """(key, raw, shape, seen).  ``seen`` is a row number that keeps later filters above this projection, so that a text's template
    is computed once."""
    plain = rows.select(F.col(key).alias("key"), F.col(text).alias("text")).where(F.col("text").isNotNull())
    return plain.select("key", words("text").alias("raw"), words(template(F.col("text"))).alias("shape"), F.monotonically_increasing_id().alias("seen"))


def _windows(tokens: DataFrame, width: int) -> DataFrame:
    """A row for each window, with its place and hash; texts shorter than the window have none."""
    places = F.when(F.size("shape") >= width, F.sequence(F.lit(1), F.size("shape") - width + 1)).otherwise(F.array().cast("array<int>"))
    return tokens.withColumn("at", F.explode(places)).withColumn("hash", F.xxhash64(F.slice("shape", F.col("at"), width)))


def _small(asked: DataFrame, *arrays: str) -> bool:
    """Whether the windows may be broadcast: their bytes, with a margin for each word and row."""
    size = sum((F.octet_length(F.array_join(a, "")) + 24 * F.size(a) for a in arrays), F.lit(64))
    return (asked.agg(F.sum(size)).first()[0] or 0) <= BROADCAST_BYTES


def _slot(word: Column) -> Column:
    return word.contains(NUMBER) | word.contains(NAME) | word.contains(UNIT)


def _consistent(doc: Column, item: Column, shape: Column) -> Column:
    """Placeholders give each value of the item one value of the document."""
    slots = F.filter(F.zip_with(F.arrays_zip(doc.alias("d"), item.alias("i")), shape, lambda p, s: F.when(_slot(s), p)), lambda p: p.isNotNull())
    left, right = F.transform(slots, lambda p: F.lower(p["d"])), F.transform(slots, lambda p: F.lower(p["i"]))
    pairs = F.size(F.array_distinct(F.zip_with(left, right, lambda a, b: F.struct(a.alias("a"), b.alias("b")))))
    return pairs == F.size(F.array_distinct(right))


def _copies(docs: DataFrame, items: DataFrame, widths: list[int], doc_id: str, text: str) -> DataFrame:
    """Windows of items that a document holds word for word, case aside; one pass for all widths."""
    said = F.transform("raw", F.lower)
    asked = items.withColumn("at", F.explode(F.sequence(F.lit(1), F.size("raw") - F.col("width") + 1))).withColumn("item_words", F.slice(said, F.col("at"), F.col("width")))
    asked = asked.select(F.col("key").alias("item_id"), F.col("at").alias("place"), "width", F.xxhash64("item_words").alias("hash"), "item_words", (F.size("raw") - F.col("width") + 1).alias("of"))
    here = docs.select(F.col(doc_id).alias("key"), F.col(text).alias("text")).where(F.col("text").isNotNull())
    here = here.select("key", words(F.lower("text")).alias("words"), F.monotonically_increasing_id().alias("seen"))
    n = F.size("words")
    if len(widths) == 1:
        width = F.lit(widths[0])
        here = here.where((F.col("seen") >= 0) & (n >= width)).withColumn("at", F.explode(F.sequence(F.lit(1), n - width + 1)))
    else:

        def places(w: int) -> Column:
            each = F.transform(F.sequence(F.lit(1), n - w + 1), lambda i: F.struct(i.alias("at"), F.lit(w).alias("width")))
            return F.when(n >= w, each).otherwise(F.array().cast("array<struct<at:int,width:int>>"))

        here = here.withColumn("spot", F.explode(F.concat(*[places(w) for w in widths]))).select("key", "words", "seen", F.col("spot.at").alias("at"), F.col("spot.width").alias("here_width"))
        width = F.col("here_width")
    here = here.withColumn("hash", F.xxhash64(F.slice("words", F.col("at"), width)))
    if _small(asked, "item_words"):
        met = here.join(F.broadcast(asked), "hash")
    else:
        met = here.select("key", "hash", F.slice("words", F.col("at"), width).alias("words"), F.lit(1).alias("at"), "seen").join(asked, "hash")
    met = met.withColumn("met", F.monotonically_increasing_id())
    met = met.where((F.col("met") >= 0) & (F.col("seen") >= 0) & (F.slice("words", F.col("at"), F.col("width")) == F.col("item_words")))
    return met.select(F.col("key").alias("doc_id"), "item_id", "place", "of", F.lit(True).alias("same"))


def leaks(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, doc_id: str = "doc_id", item_id: str = "item_id", text: str = "text", item_text: str = "text") -> DataFrame:
    """(doc_id, item_id, n_windows, n_exact, n_reparameterised, share): benchmark items of which a document holds a window.

    Counts are of the item's windows; ``share`` is of all its windows.
    """
    items = _tokens(benchmark, item_id, item_text).withColumn("width", F.least(F.size("shape"), F.lit(window))).where(F.col("width") > 0)
    widths = sorted(r[0] for r in items.select("width").distinct().collect()) or [window]  # at most ``window`` values
    source = _tokens(docs, doc_id, text)
    found = [_copies(docs, items, widths, doc_id, text)]
    for width in (w for w in widths if w >= SHORTEST):
        asked = _windows(items.where(F.col("width") == width), width)
        plain = F.size(F.filter(F.slice("shape", F.col("at"), width), lambda w: ~_slot(w)))
        asked = asked.where(plain * 2 >= width).select(
            F.col("key").alias("item_id"), F.col("at").alias("place"), "hash", F.slice("shape", F.col("at"), width).alias("item_shape"), F.slice("raw", F.col("at"), width).alias("item_raw"), (F.size("shape") - width + 1).alias("of")
        )
        here = _windows(source, width)
        if _small(asked, "item_shape", "item_raw"):
            met = here.join(F.broadcast(asked), "hash")  # generate, hash and probe are one stage; only hits leave it
        else:
            here = here.select("key", "hash", F.slice("shape", F.col("at"), width).alias("shape"), F.slice("raw", F.col("at"), width).alias("raw"), F.lit(1).alias("at"), "seen")
            met = here.join(asked, "hash")
        # the number is not deterministic, so the comparison stays above the join instead of becoming part of it
        met = met.withColumn("met", F.monotonically_increasing_id())
        held = F.slice("raw", F.col("at"), width)
        met = met.where((F.col("met") >= 0) & (F.col("seen") >= 0) & (F.slice("shape", F.col("at"), width) == F.col("item_shape")) & _consistent(held, F.col("item_raw"), F.col("item_shape")))
        same = F.transform(held, F.lower) == F.transform(F.col("item_raw"), F.lower)
        found.append(met.select(F.col("key").alias("doc_id"), "item_id", "place", "of", same.alias("same")))
    each = reduce(DataFrame.unionByName, found).groupBy("doc_id", "item_id", "place", "of").agg(F.max("same").alias("same"))
    return each.groupBy("doc_id", "item_id").agg(
        F.count(F.lit(1)).alias("n_windows"), F.count_if("same").alias("n_exact"), F.count_if(~F.col("same")).alias("n_reparameterised"), F.round(F.count(F.lit(1)) / F.max("of"), 6).alias("share")
    )


def brute_force(docs: list[tuple[int, str | None]], benchmark: list[tuple[int, str | None]], window: int = WINDOW) -> set[tuple[int, int, int, int]]:
    """The definition in plain Python: (doc_id, item_id, n_windows, n_exact)."""
    import regex

    def tokens(t):
        s = regex.sub(r"(?<=[\p{Ll}\d,;] )\p{Lu}\p{Ll}+", NAME, t)
        s = regex.sub(r"(?<![\p{L}\d])\d+(?:[.,:/]\d+)*", NUMBER, s)
        s = regex.sub(rf"(?i)({NUMBER} ?)(?:{UNITS})(?![\p{{L}}\d])", rf"\1{UNIT}", s).lower()
        cut = lambda x: [w for w in regex.split(SPACE, x) if w]
        return cut(t), cut(s)

    slot = lambda w: any(k in w for k in (NUMBER, UNIT, NAME))
    out: dict[tuple[int, int], dict[int, bool]] = {}
    for i, item in benchmark:
        raw, shape = tokens(item or "")
        width = min(window, len(shape))
        if not width:
            continue
        for d, doc in docs:
            if doc is None:
                continue
            doc_raw, doc_shape = tokens(doc)
            for q in range(len(shape) - width + 1):
                want = shape[q : q + width]
                said = [w.lower() for w in raw[q : q + width]]
                other_values = width >= SHORTEST and 2 * sum(not slot(w) for w in want) >= width
                for p in range(len(doc_shape) - width + 1):
                    held = [w.lower() for w in doc_raw[p : p + width]]
                    if held != said:
                        pairs = {(held[k], said[k]) for k in range(width) if slot(want[k])}
                        if not other_values or doc_shape[p : p + width] != want or len(pairs) != len({b for _, b in pairs}):
                            continue
                    seen = out.setdefault((d, i), {})
                    seen[q] = seen.get(q, False) or held == said
    return {(d, i, len(x), sum(x.values())) for (d, i), x in out.items()}
