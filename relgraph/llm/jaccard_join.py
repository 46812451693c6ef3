"""Jaccard similarity join of documents on word 5-grams through a MinHash LSH forest, verified exactly.

1. Every document becomes the set of its 5-word shingles; documents with one set form a class (exact copies included), and only
   the class's first document goes on.
2. The forest has ``trees`` prefix tries over signatures of ``depth`` values.  Starting from whole signatures, the matched prefix is
   shortened until the expected share of found pairs, 1 - (1 - s**d)**trees at the threshold s, reaches ``recall``; documents under one
   trie node at that depth are candidates of each other.
3. Candidate groups are joined into clusters (alternating stars), so a document's shingles travel once.  A cluster is verified in
   one task when small and in pairs of blocks when large: exact intersections by a blocked incidence product, inside the task, so that
   pairs are counted but never emitted.  Clusters over ``LARGE`` documents are dealt trie node by trie node instead, each pair at the first tree
   that has it, which keeps the work in proportion to the candidates.  Either way a pair is linked if it shares a trie node and is similar,
   so a result does not depend on how large a cluster is.
4. Links (a spanning forest of each task's pairs) give the classes of the result.

Classes are told apart by numbers of their own, so rows whose ids are null or shared by different texts do not run together.

Defined results: a document of 1 to 4 words has one shingle, all its words; one without words (null, empty) has no shingles and no links;
a null doc_id is larger than all ids and is given back as null, as is the class id of documents that all have none; rows that share id and
text count once; an empty table gives an empty table; other columns play no part.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .census import expand, squeeze
from .components import components
from .shared import shared_folder
from .textbytes import U64, Slab, combine, give_back, mix, slabs

SHINGLE = 5
TREES, DEPTH, RECALL = 20, 6, 0.9999
BLOCK, LARGE, BUCKET_DOCS = 256, 50_000, 400
KEEP_BITS = 40
LARGEST = (1 << 63) - 1
SETS = "doc_id long, tie long, set_a long, set_b long, n_shingles long, prefixes array<long>"
SHIPPED = "task long, cluster long, left int, right int, tree int, side int, no long, weight long, shingles binary, nodes binary"
COUNTED = "no long, other long, links long, texts long"


def depth_for(threshold: float, trees: int, depth: int, recall: float) -> int:
    """Shortens whole signatures until a pair at the threshold is found with probability ``recall``."""
    for d in range(depth, 1, -1):
        if 1 - (1 - threshold**d) ** trees >= recall:
            return d
    return 1


def shingle_sets(slab: Slab, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all shingles of a slab, document by document, and the bounds of each document."""
    hashes, bounds = slab.word_hashes(41), slab.word_bounds
    n = np.diff(bounds)
    doc = slab.doc_of_word
    grams = combine(hashes, width, 1)
    inside = doc[: len(grams)] == doc[width - 1 :] if len(grams) else np.zeros(0, bool)
    values, owner = grams[inside], doc[: len(grams)][inside]
    few = np.flatnonzero((n > 0) & (n < width))
    if len(few):
        extra = np.array([int(combine(hashes[bounds[i] : bounds[i + 1]], int(n[i]), 1)[0]) ^ int(n[i]) for i in few], U64)
        values, owner = np.concatenate([values, extra]), np.concatenate([owner, few])
    order = np.lexsort((values, owner))
    values, owner = values[order], owner[order]
    new = np.r_[True, (values[1:] != values[:-1]) | (owner[1:] != owner[:-1])] if len(values) else np.zeros(0, bool)
    values, owner = values[new], owner[new]
    return values, np.searchsorted(owner, np.arange(len(slab) + 1))


def multipliers(n: int) -> np.ndarray:
    return np.random.Generator(np.random.PCG64(97)).integers(0, 1 << 63, n, dtype=np.uint64) * U64(2) + U64(1)


def signatures(values: np.ndarray, bounds: np.ndarray, n: int) -> np.ndarray:
    """(documents with shingles, n) least values under n multiply-shift hashes."""
    values = values & ~U64((1 << 64 - KEEP_BITS) - 1)  # of what travels, so that a task derives the same signature
    full = np.flatnonzero(np.diff(bounds))
    out = np.zeros((len(full), n), np.uint32)
    if len(full):
        starts = bounds[full]
        for j, a in enumerate(multipliers(n)):
            out[:, j] = np.minimum.reduceat(((values * a) >> U64(32)).astype(np.uint32), starts)
    return out


def trie_nodes(signature: np.ndarray, trees: int, depth: int, at: int) -> np.ndarray:
    """The node of each document in each tree at prefix length ``at``."""
    out = np.zeros((len(signature), trees), U64)
    for t in range(trees):
        node = np.full(len(signature), (t * 0x9E3779B97F4A7C15 + 1) % (1 << 64), U64)
        for j in range(at):
            node = mix(node ^ signature[:, t * depth + j].astype(U64))
        out[:, t] = node
    return out


def _describe(batches: Iterator[pa.RecordBatch], trees: int, depth: int, at: int, width: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for slab in slabs(batch.column(2)):
            values, bounds = shingle_sets(slab, width)
            n = np.diff(bounds)
            total = np.r_[U64(0), np.cumsum(mix(values), dtype=U64)]
            other = np.r_[U64(0), np.cumsum(mix(values ^ U64(0xA5A5A5A5A5A5A5A5)), dtype=U64)]
            nodes = trie_nodes(signatures(values, bounds, trees * depth), trees, depth, at)
            row = np.cumsum(n > 0) - 1
            lists = pa.ListArray.from_arrays(pa.array((np.r_[0, np.cumsum(n > 0)] * trees).astype(np.int32)), pa.array(nodes.reshape(-1).view(np.int64)))
            assert len(row) == len(slab)
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(k).slice(slab.first_row, len(slab)) for k in (0, 1)), pa.array((total[bounds[1:]] - total[bounds[:-1]]).view(np.int64)), pa.array((other[bounds[1:]] - other[bounds[:-1]]).view(np.int64)), pa.array(n), lists],
                ["doc_id", "tie", "set_a", "set_b", "n_shingles", "prefixes"],
            )
    give_back()


def _ship(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    """text, no, weight, prefixes, tasks -> one row for each task of a class; rows that repeat a class's document add nothing."""
    seen: set[int] = set()
    for batch in batches:
        no, weight, prefixes, tasks = (batch.column(k) for k in ("no", "weight", "prefixes", "tasks"))
        for slab in slabs(batch.column("text")):
            values, bounds = shingle_sets(slab, width)
            short = values >> U64(64 - KEEP_BITS)
            rows: list[tuple] = []
            for i in range(len(slab)):
                r = slab.first_row + i
                number = no[r].as_py()
                if number not in seen:
                    seen.add(number)
                    blob = squeeze(np.diff(short[bounds[i] : bounds[i + 1]], prepend=U64(0)))
                    rest = (number, weight[r].as_py(), blob, prefixes[r].values.to_numpy().tobytes())
                    rows += [(t["task"], t["cluster"], t["left"], t["right"], t["tree"], t["side"], *rest) for t in tasks[r].as_py()]
            if rows:
                types = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], [x.split()[0] for x in SHIPPED.split(", ")])
    give_back()


def intersections(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of all pairwise intersections, by an incidence product over the values that at least two sets have."""
    n = len(sets)
    owner = np.repeat(np.arange(n), [len(s) for s in sets])
    _, value, counts = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = counts > 1
    keep = shared[value]
    value, owner = (np.cumsum(shared) - 1)[value[keep]], owner[keep]
    order = np.argsort(value, kind="stable")
    value, owner = value[order], owner[order]
    out = np.zeros((n, n), np.float64)
    step = 4096
    for low in range(0, int(shared.sum()), step):
        i, j = np.searchsorted(value, [low, low + step])
        m = np.zeros((n, step), np.float32)
        m[owner[i:j], value[i:j] - low] = 1
        out += m @ m.T
    return out


def linked_pairs(sets: list[np.ndarray], threshold: float) -> np.ndarray:
    sizes = np.array([len(s) for s in sets], np.float64)
    both = intersections(sets)
    out = both >= threshold * (sizes[:, None] + sizes[None, :] - both) - 1e-9
    np.fill_diagonal(out, False)
    return out


def forest(linked: np.ndarray) -> list[tuple[int, int]]:
    """Edges of a spanning forest of a boolean adjacency matrix."""
    todo, edges = np.ones(len(linked), bool), []
    for root in range(len(linked)):
        if todo[root]:
            todo[root] = False
            queue = [root]
            while queue:
                at = queue.pop()
                near = np.flatnonzero(linked[at] & todo)
                todo[near] = False
                edges += [(at, int(k)) for k in near]
                queue += near.tolist()
    return edges


def _verify(table: pa.Table, threshold: float) -> pa.Table:
    columns = {k: table[k].to_numpy() for k in ("cluster", "left", "right", "tree", "side", "no", "weight")}
    blobs, spots = table["shingles"], table["nodes"]
    order = np.lexsort((columns["no"], columns["tree"], columns["right"], columns["left"], columns["cluster"]))
    unit = np.stack([columns[k][order] for k in ("cluster", "left", "right", "tree")])
    cuts = np.flatnonzero(np.r_[True, (unit[:, 1:] != unit[:, :-1]).any(axis=0)]) if len(order) else []
    out: list[tuple] = []
    give_back()
    for rows in np.split(order, cuts[1:]):
        no = columns["no"][rows]
        rows = rows[np.r_[True, no[1:] != no[:-1]]]  # a repeated row counts once
        if len(rows) < 2:
            continue
        no, weight, side = columns["no"][rows], columns["weight"][rows], columns["side"][rows]
        sets = [np.cumsum(expand(blobs[int(r)].as_py(), np.uint64), dtype=np.uint64) for r in rows]
        nodes = np.stack([np.frombuffer(spots[int(r)].as_py(), np.int64) for r in rows])
        linked = linked_pairs(sets, threshold)
        if columns["left"][rows[0]] != columns["right"][rows[0]]:
            linked &= side[:, None] != side[None, :]
        tree = int(columns["tree"][rows[0]])
        meet = np.zeros_like(linked)
        for t in range(nodes.shape[1] if tree < 0 else tree):
            meet |= nodes[:, t, None] == nodes[None, :, t]
        linked &= meet if tree < 0 else ~meet  # node by node, a pair counts in the first tree whose node it shares
        links, texts = linked @ weight, linked.sum(axis=1)
        out += [(int(no[i]), None, int(links[i]), int(texts[i])) for i in np.flatnonzero(texts)]
        out += [(int(no[i]), int(no[j]), 0, 0) for i, j in forest(linked)]
    return pa.Table.from_arrays([pa.array(c, pa.int64()) for c in (zip(*out, strict=True) if out else [[]] * 4)], names=["no", "other", "links", "texts"])


def similar_documents(docs: DataFrame, threshold: float = 0.8, recall: float = RECALL, trees: int = TREES, depth: int = DEPTH, width: int = SHINGLE, doc_id: str = "doc_id", text: str = "text", large: int = LARGE) -> DataFrame:
    """(doc_id, class_id, n_links, copy_of, n_texts), one row per document.

    ``class_id``: least id of the documents reachable over links; ``n_links``: other documents with similarity >= threshold;
    ``copy_of``: least id with the same shingles; ``n_texts``: other sets among the links.
    """
    spark = docs.sparkSession
    folder = shared_folder(spark, "jaccard")
    at = depth_for(threshold, trees, depth, recall)
    plain = docs.select(F.coalesce(F.col(doc_id).cast("long"), F.lit(LARGEST)).alias("doc_id"), F.xxhash64(F.col(text)).alias("tie"), F.col(text).alias("text"))
    plain.mapInArrow(partial(_describe, trees=trees, depth=depth, at=at, width=width), SETS).write.parquet(f"{folder}/sets")
    sets = spark.read.schema(SETS).parquet(f"{folder}/sets")
    filled = sets.where("n_shingles > 0")
    classes = filled.groupBy("set_a", "set_b", "n_shingles").agg(F.min(F.struct("doc_id", "tie")).alias("rep"), F.count_distinct("doc_id").alias("weight"), F.first("prefixes").alias("prefixes"))
    classes.withColumn("no", F.monotonically_increasing_id()).write.parquet(f"{folder}/classes")
    classes = spark.read.parquet(f"{folder}/classes")

    nodes = classes.select("no", F.posexplode("prefixes").alias("tree", "node"))
    firsts = nodes.groupBy("tree", "node").agg(F.min("no").alias("least"), F.count(F.lit(1)).alias("n")).where("n > 1")
    clusters = components(nodes.join(firsts, ["tree", "node"]).where("no <> least").select(F.col("no").alias("a"), F.col("least").alias("b")).distinct())
    sizes = clusters.groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    members = clusters.join(sizes, "label").withColumnRenamed("id", "no").join(classes.select("no", "rep.doc_id", "rep.tie", "weight", "prefixes"), "no")
    buckets = max(1, filled.count() // BUCKET_DOCS)

    blocks = F.ceil(F.col("n") / BLOCK).cast("int")
    own = F.pmod(F.xxhash64("no"), blocks).cast("int")
    keep = ("no", "doc_id", "tie", "weight", "prefixes")

    def task(cluster, left, right, tree, side):
        return F.struct(F.xxhash64(cluster, left, right, tree).alias("task"), cluster.alias("cluster"), left.alias("left"), right.alias("right"), tree.alias("tree"), side.alias("side"))

    zero = F.lit(0)
    small = members.where(F.col("n") <= BLOCK).select(*keep, F.array(F.struct(F.pmod(F.xxhash64("label"), F.lit(buckets)).alias("task"), F.col("label").alias("cluster"), zero.alias("left"), zero.alias("right"), F.lit(-1).alias("tree"), zero.alias("side"))).alias("tasks"))
    middle = members.where((F.col("n") > BLOCK) & (F.col("n") <= large)).withColumn("own", own).withColumn("blocks", blocks)
    middle = middle.select(
        *keep,
        F.transform(F.sequence(zero, F.col("blocks") - 1), lambda o: task(F.col("label"), F.least("own", o), F.greatest("own", o), F.lit(-1), (F.col("own") > o).cast("int"))).alias("tasks"),
    )
    huge = members.where(F.col("n") > large).select(*keep, F.posexplode("prefixes").alias("tree", "node"))
    crowd = huge.groupBy("tree", "node").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    huge = huge.join(crowd, ["tree", "node"]).withColumn("blocks", blocks).withColumn("own", own)
    huge = huge.select(
        *keep,
        F.explode(F.transform(F.sequence(zero, F.col("blocks") - 1), lambda o: task(F.col("node"), F.least("own", o), F.greatest("own", o), F.col("tree"), (F.col("own") > o).cast("int")))).alias("t"),
    ).groupBy(*keep).agg(F.collect_list("t").alias("tasks"))
    work = small.unionByName(middle).unionByName(huge)

    shipped = plain.join(work, ["doc_id", "tie"]).select("text", "no", "weight", "prefixes", "tasks").mapInArrow(partial(_ship, width=width), SHIPPED)
    counted = shipped.groupBy("task").applyInArrow(lambda t: _verify(t, threshold), COUNTED)
    counted.write.parquet(f"{folder}/counted")
    counted = spark.read.schema(COUNTED).parquet(f"{folder}/counted")
    labels = components(counted.where("other IS NOT NULL").select(F.col("no").alias("a"), F.col("other").alias("b"))).withColumnRenamed("id", "no")
    found = counted.groupBy("no").agg(F.sum("links").alias("links"), F.sum("texts").alias("texts")).join(labels, "no", "left")
    per_class = classes.select("set_a", "set_b", "n_shingles", "no", F.col("rep.doc_id").alias("rep"), "weight").join(found, "no", "left")
    least = per_class.where("label IS NOT NULL").groupBy("label").agg(F.min("rep").alias("least"))
    per_class = per_class.join(least, "label", "left")
    per_doc = sets.select("doc_id", "set_a", "set_b", "n_shingles").join(per_class, ["set_a", "set_b", "n_shingles"], "left")
    given = lambda c: F.nullif(c, F.lit(LARGEST))
    return per_doc.select(
        given(F.col("doc_id")).alias("doc_id"),
        given(F.coalesce("least", "rep", "doc_id")).alias("class_id"),
        (F.coalesce("links", F.lit(0)) + F.coalesce("weight", F.lit(1)) - 1).alias("n_links"),
        given(F.coalesce("rep", "doc_id")).alias("copy_of"),
        F.coalesce("texts", F.lit(0)).alias("n_texts"),
    )


def brute_force(rows: list[tuple[int, str | None]], threshold: float = 0.8, width: int = SHINGLE) -> dict[int, tuple[int, int]]:
    """doc_id -> (class_id, n_links) by comparing all pairs; small inputs with distinct ids."""
    import re

    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        sets[i] = {tuple(w[j : j + width]) for j in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set())
    ids = sorted(sets)
    label, links = {i: i for i in ids}, dict.fromkeys(ids, 0)

    def root(i):
        while label[i] != i:
            i = label[i]
        return i

    for x, i in enumerate(ids):
        for j in ids[x + 1 :]:
            a, b = sets[i], sets[j]
            if a and b and len(a & b) >= threshold * len(a | b) - 1e-9:
                links[i] += 1
                links[j] += 1
                p, q = sorted((root(i), root(j)))
                label[q] = p
    return {i: (root(i), links[i]) for i in ids}
