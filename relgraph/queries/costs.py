"""Queries of baselines, measures and the cache."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import catalog, layers, metagraph, readcounts, sample
from ..cache import policy
from ..catalog import G1_BASE, G5_BASE, types_of
from ..exec import relation_first
from ..functions.vectors import long_form
from ..metrics import measures
from ..partition import nodes as parts
from ..partition import schema_tree
from ..registry import query
from . import sqltext as q
from .methods import ALL, VISITS_CTE, order_batches, planned, small_graph

P = 2
TAGGED = f"{q.graph_ctes(ALL)}, {q.random_part(P)}, {q.TAGGED}"

# ---- node partitions -------------------------------------------------------------------------------------------------------------


@query("random_partition", f"WITH {q.nodes_cte(types_of(ALL))}, {q.random_part(4)} SELECT type, id, part FROM part")
def random_partition(spark, sf):
    return parts.random_nodes(catalog.commerce(spark, sf), 4)


TYPEWISE = f"part AS (SELECT type, id, CAST((row_number() OVER (PARTITION BY type ORDER BY {q.hash_int('0', 'type', 'id')} * 1000003 + id) - 1) % {P} AS INT) AS part FROM nodes)"


@query("typewise_partition", f"WITH {q.nodes_cte(types_of(G1_BASE))}, {TYPEWISE} SELECT type, id, part FROM part")
def typewise_partition(spark, sf):
    return parts.typewise_random(catalog.g4(spark, sf), P)


@query("cut_edges", f"WITH {TAGGED} SELECT relation, count(*) AS n_edges, count(*) FILTER (WHERE src_part <> dst_part) AS n_cut FROM tagged GROUP BY relation")
def cut_edges(spark, sf):
    g = catalog.commerce(spark, sf)
    return measures.cut_edges(g, parts.random_nodes(g, P))


BOUNDARY = "far AS (SELECT * FROM tagged WHERE src_part <> dst_part), ends AS (SELECT src_part AS part, src_type AS type, src AS id FROM far UNION SELECT dst_part, dst_type, dst FROM far)"


@query("boundary_nodes", f"WITH {TAGGED}, {BOUNDARY} SELECT part, count(*) AS n_boundary FROM ends GROUP BY part")
def boundary_nodes(spark, sf):
    g = catalog.commerce(spark, sf)
    return measures.boundary_nodes(g, parts.random_nodes(g, P))


@query("comm_volume", f"WITH {TAGGED}, {BOUNDARY.split(', ends')[0]} SELECT part, count(*) AS volume FROM (SELECT src_part AS part, src_type, src, dst_part FROM far UNION SELECT dst_part, dst_type, dst, src_part FROM far) GROUP BY part")
def comm_volume(spark, sf):
    g = catalog.commerce(spark, sf)
    return measures.comm_volume(g, parts.random_nodes(g, P))


@query("prop3", """WITH e AS (SELECT o_custkey AS s, o_orderkey AS d FROM orders), far AS (SELECT * FROM e WHERE s % 2 <> d % 2),
n AS (SELECT count(*) AS cut, count(DISTINCT d) FILTER (WHERE d % 2 = 0) + count(DISTINCT s) FILTER (WHERE s % 2 = 0) AS b0, count(DISTINCT d) FILTER (WHERE d % 2 = 1) + count(DISTINCT s) FILTER (WHERE s % 2 = 1) AS b1 FROM far)
SELECT cut, b0, b1, greatest(b0, b1) <= cut AS holds FROM n""")
def prop3(spark, sf):
    """Largest boundary against cut edges, customers and orders parted by id mod 2."""
    g = catalog.commerce(spark, sf)
    only = g.only([g.relation("customer>order")])
    part = g.long_nodes().select("type", "id", F.pmod("id", F.lit(2)).cast("int").alias("part"))
    b = measures.boundary_nodes(only, part).agg(F.sum(F.when(F.col("part") == 0, F.col("n_boundary"))).alias("b0"), F.sum(F.when(F.col("part") == 1, F.col("n_boundary"))).alias("b1"))
    cut = measures.cut_edges(only, part).select(F.col("n_cut").alias("cut"))
    return cut.crossJoin(b).withColumn("holds", F.greatest("b0", "b1") <= F.col("cut"))


@query("halo_edges", f"WITH {TAGGED} SELECT part, count(*) AS n_edges FROM (SELECT dst_part AS part, relation, src, dst FROM tagged UNION ALL SELECT src_part, relation, src, dst FROM tagged WHERE src_part <> dst_part) GROUP BY part")
def halo_edges(spark, sf):
    g = catalog.commerce(spark, sf)
    return parts.with_halo(g, parts.random_nodes(g, P)).groupBy("part").agg(F.count(F.lit(1)).alias("n_edges"))


@query("contiguous_ids", f"WITH {q.nodes_cte(types_of(ALL))}, {q.random_part(P)} SELECT part, type, id, row_number() OVER (ORDER BY part, type, id) - 1 AS new_id FROM part")
def contiguous_ids(spark, sf):
    return parts.relabel_contiguous(parts.random_nodes(catalog.commerce(spark, sf), P))


@query("partition_book", f"WITH {q.graph_ctes(ALL)} SELECT 'nodes' AS kind, (SELECT count(*) FROM nodes) * 8 AS bytes UNION ALL SELECT 'relations', (SELECT count(DISTINCT relation) FROM edges) * 8")
def partition_book(spark, sf):
    g = catalog.commerce(spark, sf)
    return g.long_nodes().agg((F.count(F.lit(1)) * 8).alias("bytes")).select(F.lit("nodes").alias("kind"), "bytes").unionByName(spark.createDataFrame([("relations", len(g.relations) * 8)], "kind string, bytes long"))


@query("feature_split", "WITH n AS (SELECT count(*) AS n FROM embeddings) SELECT o_orderkey AS id, CAST(p AS INT) AS part, CAST(i AS INT) AS dim, CAST(embedding[32 * p + i + 1] AS DOUBLE) AS val FROM orders JOIN embeddings ON vec_id = o_orderkey % (SELECT n FROM n), range(2) AS t(p), range(32) AS u(i)")
def feature_split(spark, sf):
    return long_form(parts.feature_split(catalog.g4(spark, sf), 2).where(F.col("type") == "order").select("id", "part", F.col("feat").alias("h")), ["id", "part"], digits=None)


def _multilevel(kind):
    def run(spark, sf):
        from ..sources.folders import ensure_checkpoint_dir

        ensure_checkpoint_dir(spark)
        g = small_graph(spark, sf, G5_BASE)
        part = (parts.mincut_nodes if kind == "cut" else parts.minvol_nodes)(g, P)
        sizes = part.groupBy("part").agg(F.count(F.lit(1)).alias("n_nodes"))
        cut = measures.cut_edges(g, part).agg(F.sum("n_cut").alias("n_cut"), F.sum("n_edges").alias("n_edges"))
        return sizes.crossJoin(cut)

    return run


query("mincut_partition")(_multilevel("cut"))
query("minvol_partition")(_multilevel("volume"))

# ---- bytes ---------------------------------------------------------------------------------------------------------------------

G5_SAMPLE = f"{q.graph_ctes(G5_BASE)}, {q.random_part(P)}, {q.batch_cte(1024)}, keyed AS (SELECT b.batch_id * {P} + p.part AS batch_id, b.id FROM batch b JOIN part p ON p.type = 'order' AND p.id = b.id), {q.sample_ctes([25, 20]).replace('FROM batch)', 'FROM keyed)')}"


def _blocks(spark, sf):
    g = small_graph(spark, sf, G5_BASE)
    part = parts.random_nodes(g, P)
    batch = measures.keyed_by_worker(order_batches(spark, sf), part, "order", P)
    return g, part, sample.sample_khop(g, batch, [25, 20], store=True)


@query("comm_sample", " UNION ALL ".join(f"""SELECT * FROM (WITH {G5_SAMPLE}, far AS (SELECT h.* FROM hop{i} h JOIN part p ON p.type = h.dst_type AND p.id = h.dst WHERE p.part <> h.batch_id % {P})
SELECT {i} AS hop, (SELECT count(*) FROM (SELECT DISTINCT batch_id, dst_type, dst FROM far)) * 8 + (SELECT count(*) FROM far) * 16 AS bytes)""" for i in (1, 2)))
def comm_sample(spark, sf):
    _, part, hops = _blocks(spark, sf)
    return measures.sample_bytes(hops, part, P)


@query("comm_feature", f"""WITH {G5_SAMPLE}, far AS (SELECT DISTINCT h.batch_id, h.src_type AS type, h.src FROM hop2 h JOIN part p ON p.type = h.src_type AND p.id = h.src WHERE p.part <> h.batch_id % {P})
SELECT type, count(*) AS n_remote, count(*) * 16 AS bytes, count(*) * 16 AS gradient_bytes FROM far GROUP BY type""")
def comm_feature(spark, sf):
    g, part, hops = _blocks(spark, sf)
    return measures.feature_bytes(hops[1], part, g, P)


PARTIAL_SQL = planned(G5_BASE, 2, f""", {q.batch_cte(1024)}, m AS (SELECT DISTINCT b.batch_id, a.part_id, e.dst FROM assigned a JOIN edges e ON e.relation = a.tree_id JOIN batch b ON b.id = e.dst)
SELECT 2 AS layer, count(*) AS rows, count(*) * 512 AS bytes FROM m WHERE part_id <> {q.hash_int('0', repr('designated'), 'batch_id')} % 2""")


def _partials(spark, sf):
    g = small_graph(spark, sf, G5_BASE)
    sent = relation_first.forward(g, schema_tree.partition(g, P), layers.rgcn(g, 4, 2))[1]
    return sent.join(order_batches(spark, sf).withColumnRenamed("id", "dst"), "dst").withColumn("w", sample.designated_worker(F.col("batch_id"), P))


@query("comm_partial", PARTIAL_SQL)
def comm_partial(spark, sf):
    return measures.partial_bytes(_partials(spark, sf), 64, "w")


@query("message_count", PARTIAL_SQL.replace("SELECT 2 AS layer, count(*) AS rows, count(*) * 512 AS bytes", "SELECT part_id, count(*) * 2 AS messages").replace(" % 2", " % 2 GROUP BY part_id"))
def message_count(spark, sf):
    """Rows sent to the designated worker and gradient rows sent back, by part."""
    return _partials(spark, sf).where("part_id <> w").groupBy("part_id").agg((F.count(F.lit(1)) * 2).alias("messages"))


@query("comm_partial_all_layers")
def comm_partial_all_layers(spark, sf):
    """Partials of a plain relation partition cross at every layer and for every type."""
    g = small_graph(spark, sf, G5_BASE)
    owner = schema_tree.relation_partition(metagraph.measure(g), P)
    messages = relation_first.forward_all_layers(g, owner, layers.rgcn(g, 4, 2))[1]
    return messages.groupBy("layer", "type", "part_id").agg(F.count(F.lit(1)).alias("rows"), (F.count(F.lit(1)) * 512).alias("bytes"))


# ---- storage -------------------------------------------------------------------------------------------------------------------

STORAGE_TAIL = """, ends AS (SELECT part_id, src_type AS type FROM owned JOIN links USING (relation) UNION SELECT part_id, dst_type FROM owned JOIN links USING (relation)),
e AS (SELECT part_id AS part, CAST(sum(n_edges) * 16 AS BIGINT) AS topology, count(*) * 8 AS book FROM owned JOIN links USING (relation) GROUP BY part_id),
n AS (SELECT part_id AS part, CAST(sum(n_nodes) * 48 AS BIGINT) AS learnable FROM ends JOIN counts USING (type) GROUP BY part_id)
SELECT part, topology, CAST(0 AS BIGINT) AS features, learnable, book FROM e JOIN n USING (part)"""


def _storage(k):
    def run(spark, sf):
        g = catalog.commerce(spark, sf)
        return spark.createDataFrame(measures.storage_plan(schema_tree.partition(g, P, k), g), "part int, topology long, features long, learnable long, book long")

    return run


query("storage_stp_k2", planned(ALL, 2, STORAGE_TAIL))(_storage(2))
query("storage_stp_k3", planned(ALL, 3, STORAGE_TAIL))(_storage(3))


@query("storage_random", f"""WITH {TAGGED}, h AS (SELECT dst_part AS part FROM tagged UNION ALL SELECT src_part FROM tagged WHERE src_part <> dst_part), e AS (SELECT part, count(*) * 17 AS topology FROM h GROUP BY part)
SELECT e.part, topology, CAST(0 AS BIGINT) AS features, n * 48 AS learnable, n * 9 AS book FROM e JOIN (SELECT part, count(*) AS n FROM part GROUP BY part) USING (part)""")
def storage_random(spark, sf):
    g = catalog.commerce(spark, sf)
    return measures.storage_nodes(g, parts.random_nodes(g, P))


@query("storage_typewise", f"""WITH {q.graph_ctes(G1_BASE)}, {TYPEWISE}, {q.TAGGED}, h AS (SELECT dst_part AS part FROM tagged UNION ALL SELECT src_part FROM tagged WHERE src_part <> dst_part), e AS (SELECT part, count(*) * 17 AS topology FROM h GROUP BY part)
SELECT e.part, topology, n * 256 AS features, CAST(0 AS BIGINT) AS learnable, n * 9 AS book FROM e JOIN (SELECT part, count(*) AS n FROM part GROUP BY part) USING (part)""")
def storage_typewise(spark, sf):
    g = catalog.g4(spark, sf)
    return measures.storage_nodes(g, parts.typewise_random(g, P))


# ---- cache ---------------------------------------------------------------------------------------------------------------------

#: Widths of G1 in the cache queries: order static, the others learnable.
ROWS = {"order": (28, False), "customer": (768, True), "part": (768, True), "supplier": (768, True)}
BUDGET = 200_000
TYPES_CTE = "types(type, row_bytes, penalty, learnable) AS (VALUES " + ", ".join(f"('{t}', {b}, CAST({2 if learn else 1} * (1.0 + {b} / 256.0) / {b} AS DOUBLE), {learn})" for t, (b, learn) in ROWS.items()) + ")"


def allocation_cte(score: str) -> str:
    return f"alloc AS (SELECT type, visits, share, CAST(floor(share * {BUDGET} + 1e-9) AS BIGINT) AS bytes, CAST(floor((share * {BUDGET} + 1e-9) / row_bytes) AS BIGINT) AS rows FROM (SELECT type, row_bytes, v AS visits, {score} / sum({score}) OVER () AS share FROM (SELECT type, CAST(sum(visits) AS BIGINT) AS v FROM visits GROUP BY type) JOIN types USING (type)))"


def cache_ctes(score: str = "(v * penalty)") -> str:
    return f"{VISITS_CTE}, {TYPES_CTE}, {allocation_cte(score)}, held AS (SELECT type, id FROM (SELECT type, id, row_number() OVER (PARTITION BY type ORDER BY visits DESC, id) AS rk FROM visits) JOIN alloc USING (type) WHERE rk <= rows)"


def _profile(spark, sf, epoch=0):
    g = catalog.g1(spark, sf)
    return g, sample.stored(sample.presample(g, order_batches(spark, sf), epoch=epoch), "visits"), policy.type_frame(g)  # a row per node, read several times


@query("miss_penalty", f"WITH {q.nodes_cte(types_of(G1_BASE))}, {TYPES_CTE} SELECT type, CAST(row_bytes AS BIGINT) AS row_bytes, round(penalty, 9) AS penalty, learnable, count(*) AS n_rows, CAST(sum(row_bytes) AS BIGINT) AS total_bytes FROM types JOIN nodes USING (type) GROUP BY ALL")
def miss_penalty(spark, sf):
    """Penalty of a cached byte by type, and the rows of the tables that it holds for."""
    g = catalog.g1(spark, sf)
    types = policy.type_frame(g).withColumn("penalty", F.round("penalty", 9))
    return metagraph.type_counts(g).join(F.broadcast(types), "type").select("type", "row_bytes", "penalty", "learnable", F.col("n_nodes").alias("n_rows"), (F.col("n_nodes") * F.col("row_bytes")).alias("total_bytes"))


def _allocation(hotness):
    def run(spark, sf):
        _, visits, types = _profile(spark, sf)
        return policy.allocate_cache(visits, types, BUDGET, hotness).withColumn("share", F.round("share", 6))

    return run


query("cache_allocation", f"WITH {VISITS_CTE}, {TYPES_CTE}, {allocation_cte('(v * penalty)')} SELECT type, visits, round(share, 6) AS share, bytes, rows FROM alloc")(_allocation(False))
query("cache_allocation_hotness", f"WITH {VISITS_CTE}, {TYPES_CTE}, {allocation_cte('CAST(v AS DOUBLE)')} SELECT type, visits, round(share, 6) AS share, bytes, rows FROM alloc")(_allocation(True))


def _held(spark, sf, hotness=False):
    g, visits, types = _profile(spark, sf)
    return g, visits, types, policy.fill_by_budget(visits, types, BUDGET, hotness)


@query("cache_content", f"WITH {cache_ctes()} SELECT type, id FROM held")
def cache_content(spark, sf):
    return _held(spark, sf)[3]


@query("cache_owner", f"WITH {cache_ctes()} SELECT type, id, CAST(id % 8 AS INT) AS slot FROM held")
def cache_owner(spark, sf):
    return _held(spark, sf)[3].withColumn("slot", policy.cache_owner(F.col("id"), 8))


NEXT_CTE = q.sample_ctes([25, 20], epoch=1).replace("front", "nfront").replace("hop1", "nhop1").replace("hop2", "nhop2").replace("FROM batch)", "FROM nbatch)") + ", later AS (SELECT type, id, count(*) AS visits FROM (SELECT batch_id, 'order' AS type, id FROM nbatch UNION SELECT batch_id, src_type, src FROM nhop1 UNION SELECT batch_id, src_type, src FROM nhop2) GROUP BY type, id)"


def _next_epoch(spark, sf, g):
    batch = sample.batches(g.nodes["order"].select("id"), 1024, epoch=1)
    return sample.presample(g, batch, epoch=1)


@query("cache_hit_rate", f"WITH {cache_ctes()}, {q.batch_cte(1024, epoch=1).replace('batch AS', 'nbatch AS')}, {NEXT_CTE} SELECT l.type, CAST(sum(l.visits) AS BIGINT) AS visits, CAST(coalesce(sum(l.visits) FILTER (WHERE h.id IS NOT NULL), 0) AS BIGINT) AS hits, round(coalesce(sum(l.visits) FILTER (WHERE h.id IS NOT NULL), 0) / sum(l.visits), 6) AS rate FROM later l LEFT JOIN held h ON h.type = l.type AND h.id = l.id GROUP BY l.type")
def cache_hit_rate(spark, sf):
    """Hits of the next epoch's reads on contents chosen from the profiled epoch."""
    g, _, _, held = _held(spark, sf)
    return policy.hit_rate(_next_epoch(spark, sf, g), held)


def _miss_cost(hotness):
    def run(spark, sf):
        _, visits, types, held = _held(spark, sf, hotness)
        return policy.miss_cost(visits, held, types).withColumn("cost", F.round("cost", 3))

    return run


MISS_SQL = "SELECT v.type, round(sum(v.visits * penalty * row_bytes), 3) AS cost FROM visits v JOIN types USING (type) WHERE NOT EXISTS (SELECT 1 FROM held h WHERE h.type = v.type AND h.id = v.id) GROUP BY v.type"
query("miss_cost", f"WITH {cache_ctes()} {MISS_SQL}")(_miss_cost(False))
query("miss_cost_hotness", f"WITH {cache_ctes('CAST(v AS DOUBLE)')} {MISS_SQL}")(_miss_cost(True))


DEVICES_CTE = "devices AS (SELECT batch_id, id, ntile(4) OVER (PARTITION BY batch_id ORDER BY id) - 1 AS slot FROM batch), hits AS (SELECT DISTINCT h.batch_id, h.src_type AS type, h.src AS id, d.slot FROM hop1 h JOIN devices d ON d.batch_id = h.batch_id AND d.id = h.dst)"


@query("cache_hit_split", f"WITH {cache_ctes()}, {DEVICES_CTE} SELECT v.type, count(*) FILTER (WHERE h.id IS NOT NULL AND v.id % 4 = slot) AS local, count(*) FILTER (WHERE h.id IS NOT NULL AND v.id % 4 <> slot) AS peer, count(*) FILTER (WHERE h.id IS NULL) AS miss FROM hits v LEFT JOIN held h ON h.type = v.type AND h.id = v.id GROUP BY v.type")
def cache_hit_split(spark, sf):
    """First-hop reads of the four devices that share each batch evenly: from the own slot, a peer's slot, or not cached."""
    g, _, _, held = _held(spark, sf)
    devices = sample.split_even(order_batches(spark, sf), 4).select((F.col("batch_id") * 4 + F.col("device")).alias("batch_id"), "id")
    counts = readcounts.read_counts(g, devices, [25], mod=4, last_only=True)
    reads = counts.select(readcounts.type_name(g).alias("type"), "id", F.posexplode("n").alias("slot", "visits")).where("visits > 0")
    return policy.hit_split(reads, held, 4)


@query("replica_sync_bytes", f"WITH {cache_ctes()} SELECT v.type, CAST(sum(v.visits * row_bytes) * 3 AS BIGINT) AS bytes FROM visits v JOIN held h ON h.type = v.type AND h.id = v.id JOIN types t ON t.type = v.type WHERE learnable GROUP BY v.type")
def replica_sync_bytes(spark, sf):
    _, visits, types, held = _held(spark, sf)
    return policy.replica_sync_bytes(visits, held, types, 4)


@query("fetch_features", f"WITH {q.graph_ctes(G1_BASE)}, {q.initial_cte(G1_BASE)} SELECT id, dim, val FROM h0 WHERE type = 'part' AND id % 3 <> 0")
def fetch_features(spark, sf):
    """Cached even ids and stored others give what a plain join gives."""
    g = small_graph(spark, sf, G1_BASE)
    store = g.initial("part")
    got = policy.fetch_features(store, store.where("id % 2 = 0"), g.nodes["part"].where("id % 3 <> 0").select("id"))
    return long_form(got, ["id"], digits=None)


@query("lru_cache")
def lru_cache(spark, sf):
    """(part, reads, lru, static): hits of replacement on every read and of fixed contents of as many rows, over one epoch's reads in batch order."""
    g, visits, _, held = _held(spark, sf)
    trace = sample.presample_trace(g, order_batches(spark, sf)).withColumn("part", F.pmod("step", F.lit(4)).cast("int"))
    rows = held.count()
    lru = policy.simulate_lru(trace, rows).select("part", "reads", F.col("hits").alias("lru"))
    hottest = visits.orderBy(F.desc("visits"), "type", "id").limit(rows).select("type", "id")  # the cache's size is the feature
    fixed = trace.join(hottest, ["type", "id"], "left_semi").groupBy("part").agg(F.count(F.lit(1)).alias("static"))
    return lru.join(fixed, "part", "left").select("part", "reads", "lru", F.coalesce("static", F.lit(0)).alias("static"))
