"""Relations between texts, hosts, turns and vectors, for graphs over a corpus."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.vectors import dot
from .relational import q


ITEM_BLOCK = 16 << 20


def holders(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, item_id) of texts that contain an item's text, of any length, anywhere.

    One pass over the documents for each ``ITEM_BLOCK`` bytes of items: an automaton finds all items of a block at once.  A null contains
    nothing and is contained nowhere; an empty item is contained in every text.
    """
    known = items.where("text IS NOT NULL").select(F.col("item_id").cast("long").alias("item_id"), "text")
    size = known.agg(F.sum(F.octet_length("text") + 16)).first()[0] or 0
    blocks = int(size // ITEM_BLOCK) + 1
    out = []
    for k in range(blocks):
        mine = known.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k).toArrow()  # of bounded size
        by_text: dict[str, list[int]] = {}
        for i, t in zip(mine["item_id"].to_pylist(), mine["text"].to_pylist(), strict=True):
            by_text.setdefault(t, []).append(i)

        def find(batches: Iterator[pa.RecordBatch], by_text=by_text) -> Iterator[pa.RecordBatch]:
            import ahocorasick

            machine, always = ahocorasick.Automaton(), by_text.get("", [])
            for t, ids in by_text.items():
                if t:
                    machine.add_word(t, ids)
            machine.make_automaton()
            for batch in batches:
                pairs = []
                for d, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    if t is not None:
                        found = set(always)
                        if len(machine):
                            for _, ids in machine.iter(t):
                                found.update(ids)
                        pairs += [(d, i) for i in found]
                yield pa.RecordBatch.from_arrays([pa.array([x[j] for x in pairs], pa.int64()) for j in (0, 1)], ["doc_id", "item_id"])

        out.append(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(find, "doc_id long, item_id long"))
    return reduce(DataFrame.unionByName, out)


@q("corpus_contains", "SELECT doc_id, item_id FROM documents JOIN benchmark b ON contains(documents.text, b.text)")
def corpus_contains(t):
    return holders(t["documents"], t["benchmark"])


@q("corpus_hosts", "SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY host")
def corpus_hosts(t):
    return t["pages"].groupBy(F.regexp_extract("url", "^[a-z]+://([^/:?#]+)", 1).alias("host")).agg(F.count(F.lit(1)).alias("n"))


@q("corpus_turns", "SELECT last, role, count(*) AS n FROM (SELECT role, lag(role) OVER (PARTITION BY conv_id ORDER BY turn) AS last FROM conversations) GROUP BY last, role")
def corpus_turns(t):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return t["conversations"].select("role", F.lag("role").over(w).alias("last")).groupBy("last", "role").agg(F.count(F.lit(1)).alias("n"))


BANDS, ROWS = 24, 3


@q("corpus_near_copies", """WITH w AS (SELECT doc_id, string_split_regex(trim(text, ' ' || chr(9) || chr(10) || chr(13)), '\\s+') AS w FROM documents WHERE regexp_matches(text, '\\S')),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM w)),
k AS (SELECT doc_id, count(*) AS n, list_sort(list(g)) AS gs FROM s GROUP BY doc_id), c AS (SELECT doc_id, n, min(doc_id) OVER (PARTITION BY gs) AS rep FROM k),
r AS (SELECT s.* FROM s JOIN c USING (doc_id) WHERE c.doc_id = c.rep), p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM r a JOIN r b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL)
SELECT 'near' AS kind, p.a, p.b FROM p JOIN c x ON x.doc_id = p.a JOIN c y ON y.doc_id = p.b WHERE p.c >= 0.8 * (x.n + y.n - p.c) UNION ALL SELECT 'copy', rep, doc_id FROM c WHERE rep <> doc_id""")
def corpus_near_copies(t):
    """document-document relation: copies point to the first of their class, and classes with a Jaccard similarity of 0.8 or more over
    5-word shingles (all words of shorter texts) are joined by their first documents.

    Candidates share one of 24 bands of 3 least hashes: a pair at 0.8 is missed with probability (1 - 0.8**3)**24, about 3e-8.  Copies
    never meet in a band.
    """
    w = F.filter(F.split("text", r"\s+"), lambda x: x != "")
    s = t["documents"].where(F.col("text").isNotNull()).select("doc_id", w.alias("w")).where(F.size("w") > 0)
    starts = F.sequence(F.lit(1), F.greatest(F.size("w") - 4, F.lit(1)))
    s = s.select("doc_id", F.array_sort(F.array_distinct(F.transform(starts, lambda i: F.xxhash64(F.slice("w", i, 5))))).alias("g"))
    keyed = s.withColumn("x", F.xxhash64("g")).withColumn("y", F.xxhash64(F.lit(1), "g"))
    classes = keyed.groupBy("x", "y").agg(F.min("doc_id").alias("rep"))
    of = keyed.select("doc_id", "x", "y").join(classes, ["x", "y"])
    copies = of.where("doc_id <> rep").select(F.lit("copy").alias("kind"), F.col("rep").alias("a"), F.col("doc_id").alias("b"))
    first = s.join(classes.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi")
    least = lambda k: F.array_min(F.transform("g", lambda x: F.xxhash64(x, F.lit(k))))
    bands = first.select("doc_id", F.posexplode(F.array(*[F.xxhash64(*[least(ROWS * k + j) for j in range(ROWS)]) for k in range(BANDS)])).alias("band", "key"))
    pairs = bands.select(F.col("doc_id").alias("a"), "band", "key").join(bands.select(F.col("doc_id").alias("b"), "band", "key"), ["band", "key"]).where("a < b").select("a", "b").distinct()
    both = pairs.join(first.select(F.col("doc_id").alias("a"), F.col("g").alias("x")), "a").join(first.select(F.col("doc_id").alias("b"), F.col("g").alias("y")), "b")
    common = F.size(F.array_intersect("x", "y"))
    return both.where(common >= 0.8 * (F.size("x") + F.size("y") - common)).select(F.lit("near").alias("kind"), "a", "b").unionByName(copies)


@q("knn_edges", """SELECT src, dst FROM (SELECT a.vec_id AS dst, b.vec_id AS src, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_inner_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 9) DESC, b.vec_id) AS rk
 FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id) WHERE rk <= 3""")
def knn_edges(t):
    """Three nearest vectors by inner product within a label's block."""
    return nearest(t["embeddings"].select("vec_id", "label", "embedding"), 3)


#: Vectors of a label that one task holds, and how many of the label it compares them with at once.
KNN_HELD, KNN_CHUNK = 4096, 2048


def nearest(vectors: DataFrame, k: int) -> DataFrame:
    """(src, dst): the ``k`` nearest others of each vector with its label, by the inner product to nine digits, then by id.

    A task holds some vectors of a label and all of the label stream past them.  Matrix products find, for each held vector, all that can be among
    the nearest; only those get the sum in order of dimensions that decides.  Vectors with nulls or without finite numbers meet the others as rows.
    """
    known = vectors.where("label IS NOT NULL AND vec_id IS NOT NULL").select(F.col("vec_id").cast("long").alias("id"), "label", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    plain = F.coalesce(F.forall("v", lambda x: x.isNotNull() & (F.abs(x) < 1e150)), F.lit(False))
    tagged = known.withColumn("plain", plain)
    v, odd = tagged.where("plain"), tagged.where("NOT plain")
    tasks = v.groupBy("label").agg(F.ceil(F.count(F.lit(1)) / KNN_HELD).cast("int").alias("n"))
    placed = v.join(tasks, "label")
    held = placed.select("label", F.pmod(F.xxhash64("id"), F.col("n")).cast("int").alias("block"), F.lit(0).alias("past"), "id", "v")
    past = placed.select("label", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("block"), F.lit(1).alias("past"), "id", "v")
    rows = held.unionByName(past).select(F.concat_ws("|", F.col("block").cast("string"), F.col("label").cast("string")).alias("task"), "past", "id", "v")
    near = rows.repartition("task").sortWithinPartitions("task", "past").mapInArrow(lambda frames: _near(frames, k), "dst long, src long, s double")
    one = lambda x, dst: x.select(F.col("id").alias(dst), "label", F.col("v").alias(f"v_{dst}"))
    apart = one(odd, "dst").join(one(tagged, "src"), "label").unionByName(one(v, "dst").join(one(odd, "src"), "label")).where("src <> dst").select("dst", "src", dot(F.col("v_dst"), F.col("v_src")).alias("s"))
    pairs = near.unionByName(apart).withColumn("s", F.round("s", 9))
    return pairs.withColumn("rk", F.row_number().over(Window.partitionBy("dst").orderBy(F.desc("s"), "src"))).where(F.col("rk") <= k).select("src", "dst")


def _near(frames: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    """Candidates (dst, src, s) of tasks whose held vectors come before those that stream past."""
    task, ids, rows, best = None, [], [], None

    def vectors(frame: pa.RecordBatch) -> np.ndarray:
        flat = frame.column(3)
        return flat.flatten().to_numpy(zero_copy_only=False).reshape(len(flat), -1)

    for frame in frames:
        tasks, pasts = (frame.column(i).to_numpy(zero_copy_only=False) for i in range(2))
        cuts = np.flatnonzero(np.r_[True, (tasks[1:] != tasks[:-1]) | (pasts[1:] != pasts[:-1])])
        for a, z in zip(cuts.tolist(), [*cuts[1:].tolist(), frame.num_rows]):
            part = frame.slice(a, z - a)
            if not pasts[a]:
                if tasks[a] != task:
                    task, ids, rows = tasks[a], [], []
                ids.append(part.column(2).to_numpy(zero_copy_only=False))
                rows.append(vectors(part))
                best = None
                continue
            if best is None:
                ids, rows = [np.concatenate(ids)], [np.concatenate(rows)]
                best = np.full((len(ids[0]), k), -np.inf)
                norms = np.linalg.norm(rows[0], axis=1)
            for b in range(a, z, KNN_CHUNK):
                some = frame.slice(b, min(KNN_CHUNK, z - b))
                src, y = some.column(2).to_numpy(zero_copy_only=False), vectors(some)
                s = rows[0] @ y.T
                s[ids[0][:, None] == src[None, :]] = -np.inf
                best = -np.partition(-np.concatenate([best, s if s.shape[1] <= k else -np.partition(-s, k - 1, axis=1)[:, :k]], axis=1), k - 1, axis=1)[:, :k]
                slack = 2e-9 + 1e-12 * norms * np.linalg.norm(y, axis=1).max()  # what rounding and the order of a sum can move
                i, j = np.nonzero((s >= (best.min(axis=1) - slack)[:, None]) & (s > -np.inf))
                exact = np.zeros(len(i))
                for d in range(y.shape[1]):
                    exact += rows[0][i, d] * y[j, d]
                order = np.lexsort((src[j], -exact, i))  # of equal products within a chunk only the first k ids can be among the nearest
                i, j, exact = i[order], j[order], exact[order]
                first = np.flatnonzero(np.r_[True, (i[1:] != i[:-1]) | (exact[1:] != exact[:-1])]) if len(i) else np.zeros(0, np.int64)
                size = np.diff(first, append=len(i))
                kept = np.arange(len(i)) - np.repeat(first, size) < k
                yield pa.RecordBatch.from_arrays([pa.array(ids[0][i[kept]]), pa.array(src[j[kept]]), pa.array(exact[kept])], ["dst", "src", "s"])
