"""Queries of the methods: graph, aggregates, models, sampling, schema-tree partitioning, execution."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import catalog, layers, metagraph, sample
from ..catalog import BASES, EDGE_SQL, G1_BASE, G5_BASE, edge_sql, types_of
from ..exec import relation_first
from ..functions.vectors import long_form
from ..graph import Relation, homogenize, metapath_pairs
from ..metrics import measures
from ..partition import schema_tree
from ..registry import query
from . import sqltext as q

ALL = tuple(EDGE_SQL)


def small_graph(spark: SparkSession, sf_dir: str, base) -> "catalog.HeteroGraph":
    """The commerce graph's types and hashed vectors with the relations of ``base``."""
    g = catalog.commerce(spark, sf_dir)
    keep = set(edge_sql(base))
    g = g.only([r for r in g.relations if r.name in keep])
    types = types_of(base)
    return catalog.HeteroGraph(spark, {t: g.types[t] for t in types}, {t: g.nodes[t] for t in types}, g.edges, "order", g.labels, "small", repeated=g.repeated, scans=g.scans)


# ---- graph -------------------------------------------------------------------------------------------------------------------


@query("graph_stats", f"WITH {q.graph_ctes(ALL)} SELECT * FROM (SELECT 'nodes' AS kind, type AS name, count(*) AS n FROM nodes GROUP BY type UNION ALL SELECT 'edges', relation, count(*) FROM edges GROUP BY relation)")
def graph_stats(spark, sf):
    g = catalog.commerce(spark, sf)
    nodes = metagraph.type_counts(g).select(F.lit("nodes").alias("kind"), F.col("type").alias("name"), F.col("n_nodes").alias("n"))
    return nodes.unionByName(metagraph.link_counts(g).select(F.lit("edges").alias("kind"), F.col("relation").alias("name"), F.col("n_edges").alias("n")))


@query("reverse_relations", f"WITH {q.edges_cte(('customer>order',))} SELECT relation, src, dst FROM edges WHERE relation = 'order>customer'")
def reverse_relations(spark, sf):
    g = catalog.commerce(spark, sf)
    return g.edges[Relation("order", "customer", "", True)].select(F.lit("order>customer").alias("relation"), "src", "dst")


@query("relation_slice_counts", f"WITH {q.graph_ctes(ALL)} SELECT relation, count(*) AS n_edges, count(DISTINCT src) AS n_src, count(DISTINCT dst) AS n_dst FROM edges GROUP BY relation")
def relation_slice_counts(spark, sf):
    return catalog.commerce(spark, sf).long_edges().groupBy("relation").agg(F.count(F.lit(1)).alias("n_edges"), F.count_distinct("src").alias("n_src"), F.count_distinct("dst").alias("n_dst"))


@query("metagraph", f"""WITH {q.graph_ctes(ALL)}, c AS (SELECT type, count(*) AS n FROM nodes GROUP BY type)
SELECT relation, src_type, dst_type, count(*) AS n_edges, max(a.n) AS n_src, max(b.n) AS n_dst FROM edges JOIN c a ON a.type = src_type JOIN c b ON b.type = dst_type GROUP BY relation, src_type, dst_type""")
def metagraph_query(spark, sf):
    return metagraph.metagraph_frame(catalog.commerce(spark, sf))


@query("metapath_pairs", f"""SELECT a.src, c.dst, count(*) AS n FROM ({EDGE_SQL['nation>customer']}) a JOIN ({EDGE_SQL['customer>order']}) b ON b.src = a.dst
JOIN (SELECT dst AS src, src AS dst FROM ({EDGE_SQL['part>order']})) c ON c.src = b.dst GROUP BY a.src, c.dst""")
def metapath_pairs_query(spark, sf):
    return metapath_pairs(catalog.commerce(spark, sf), ["nation>customer", "customer>order", "order>part"], with_counts=True)


@query("dataset_stats", " UNION ALL ".join(
    f"SELECT * FROM (WITH {q.graph_ctes(BASES[n])} SELECT '{n}' AS graph, (SELECT count(*) FROM nodes) AS n_nodes, (SELECT count(DISTINCT type) FROM nodes) AS n_types, count(*) AS n_edges, count(DISTINCT relation) AS n_relations FROM edges)" for n in BASES))
def dataset_stats(spark, sf):
    rows = []
    for n in BASES:
        g = catalog.GRAPHS[n](spark, sf)
        nodes = g.long_nodes().agg(F.count(F.lit(1)).alias("n_nodes"), F.count_distinct("type").alias("n_types"))
        edges = g.long_edges().agg(F.count(F.lit(1)).alias("n_edges"), F.count_distinct("relation").alias("n_relations"))
        rows.append(nodes.crossJoin(edges).select(F.lit(n).alias("graph"), "*"))
    return reduce(DataFrame.unionByName, rows)


@query("featureless_graph_stats")
def featureless_graph_stats(spark, sf):
    """G2: eight types, 64 relations, none with features."""
    return metagraph.link_counts(catalog.g2(spark, sf))


@query("few_relation_graph_stats", """SELECT relation, count(*) AS n_edges FROM (SELECT 'source>document' AS relation, source FROM documents UNION ALL SELECT 'lang>document', lang FROM documents
 UNION ALL SELECT 'document>source', source FROM documents UNION ALL SELECT 'document>lang', lang FROM documents) GROUP BY relation""")
def few_relation_graph_stats(spark, sf):
    return metagraph.link_counts(catalog.g6(spark, sf)).select("relation", "n_edges")


@query("homogenized_counts", f"""WITH {q.graph_ctes(ALL)}, g AS (SELECT type, id, row_number() OVER (ORDER BY type, id) - 1 AS gid FROM nodes)
SELECT e.relation, count(*) AS n, CAST(sum(a.gid) AS BIGINT) AS src_sum, CAST(sum(b.gid) AS BIGINT) AS dst_sum FROM edges e JOIN g a ON a.type = e.src_type AND a.id = e.src JOIN g b ON b.type = e.dst_type AND b.id = e.dst GROUP BY e.relation""")
def homogenized_counts(spark, sf):
    _, edges = homogenize(catalog.commerce(spark, sf))
    return edges.groupBy("relation").agg(F.count(F.lit(1)).alias("n"), F.sum("gsrc").alias("src_sum"), F.sum("gdst").alias("dst_sum"))


@query("initial_embedding", f"WITH {q.nodes_cte(types_of(ALL))}, {q.initial_cte(ALL)} SELECT type, id, dim, val FROM h0")
def initial_embedding(spark, sf):
    g = catalog.commerce(spark, sf)
    return reduce(DataFrame.unionByName, [long_form(g.initial(t).withColumn("type", F.lit(t)), ["type", "id"], digits=None) for t in g.types])


@query("initial_embedding_static", """SELECT o_orderkey AS id, CAST(i AS INT) AS dim, CASE i WHEN 0 THEN CAST(floor(o_totalprice / 1000) AS DOUBLE) / 64 WHEN 1 THEN CAST(year(o_orderdate) - 1990 AS DOUBLE) / 64
 ELSE CASE WHEN CAST(substr(o_orderpriority, 1, 1) AS INT) = i - 1 THEN CAST(1 AS DOUBLE) ELSE CAST(0 AS DOUBLE) END END AS val FROM orders, range(7) AS t(i)""")
def initial_embedding_static(spark, sf):
    return long_form(catalog.g1(spark, sf).initial("order"), ["id"], digits=None)


# ---- aggregates ----------------------------------------------------------------------------------------------------------------


def _aggregate_sql(kind: str) -> str:
    value = {"mean": "avg(h.val)", "sum": "sum(h.val)", "max": "max(h.val)"}[kind]
    return f"WITH {q.graph_ctes(G1_BASE)}, {q.initial_cte(G1_BASE)} SELECT e.dst, h.dim, round({value} + 1e-9, 6) + 0.0 AS val FROM edges e JOIN h0 h ON h.type = e.src_type AND h.id = e.src WHERE e.relation = 'part>order' GROUP BY e.dst, h.dim"


def _aggregate(kind):
    def run(spark, sf):
        g = small_graph(spark, sf, G1_BASE)
        return long_form(layers.agg_relation(g.edges[g.relation("part>order")], g.initial("part"), catalog.DIM, kind), ["dst"])

    return run


for _kind in ("mean", "sum", "max"):
    query(f"agg_{_kind}", _aggregate_sql(_kind))(_aggregate(_kind))


@query("agg_gcn_norm", f"""WITH {q.graph_ctes(G1_BASE)}, {q.initial_cte(G1_BASE)}, e AS (SELECT src, dst, count(*) OVER (PARTITION BY src) AS du, count(*) OVER (PARTITION BY dst) AS dv FROM edges WHERE relation = 'part>order')
SELECT e.dst, h.dim, round(sum(h.val / sqrt(du * dv)) + 1e-9, 6) + 0.0 AS val FROM e JOIN h0 h ON h.type = 'part' AND h.id = e.src GROUP BY e.dst, h.dim""")
def agg_gcn_norm(spark, sf):
    return _aggregate("gcn_norm")(spark, sf)


def _combine(kind):
    def run(spark, sf):
        g = small_graph(spark, sf, G1_BASE)
        parts = [layers.agg_relation(g.edges[r], g.initial(r.src), catalog.DIM).withColumn("relation", F.lit(r.name)) for r in g.relations if r.dst == "order"]
        return long_form(layers.combine_relations(reduce(DataFrame.unionByName, parts), catalog.DIM, kind), ["id"])

    return run


for _kind, _fn in (("sum", "sum"), ("mean", "avg"), ("max", "max")):
    query(f"combine_{_kind}", f"""WITH {q.graph_ctes(G1_BASE)}, {q.initial_cte(G1_BASE)}, a AS (SELECT e.relation, e.dst, h.dim, avg(h.val) AS val FROM edges e JOIN h0 h ON h.type = e.src_type AND h.id = e.src WHERE e.dst_type = 'order' GROUP BY ALL)
SELECT dst AS id, dim, round({_fn}(val) + 1e-9, 6) + 0.0 AS val FROM a GROUP BY dst, dim""")(_combine(_kind))


@query("combine_stack", f"""WITH {q.graph_ctes(G1_BASE)}, {q.initial_cte(G1_BASE)}, a AS (SELECT e.relation, e.dst, h.dim, avg(h.val) AS val FROM edges e JOIN h0 h ON h.type = e.src_type AND h.id = e.src WHERE e.dst_type = 'order' GROUP BY ALL)
SELECT dst AS id, CAST(row_number() OVER (PARTITION BY dst ORDER BY relation, dim) - 1 AS INT) AS dim, round(val + 1e-9, 6) + 0.0 AS val FROM a""")
def combine_stack(spark, sf):
    return _combine("stack")(spark, sf)


@query("vertex_cut_mean", _aggregate_sql("mean"))
def vertex_cut_mean(spark, sf):
    """The same mean with the slice cut by source into four, partials merged on the cut vertices."""

    g = small_graph(spark, sf, G1_BASE)
    return long_form(layers.agg_cut(layers.vertex_cut(g.edges[g.relation("part>order")], 4), g.initial("part"), catalog.DIM), ["dst"])


# ---- models --------------------------------------------------------------------------------------------------------------------


def _forward_sql(depth: int) -> str:
    return f"WITH {q.graph_ctes(G1_BASE)}, {q.initial_cte(G1_BASE)}, {q.relations_cte(G1_BASE)}, {q.rgcn_cte(G1_BASE, depth)} SELECT id, dim, round(val + 1e-9, 6) + 0.0 AS val FROM h{depth} WHERE type = 'order'"


def _rgcn_forward(depth):
    def run(spark, sf):
        g = small_graph(spark, sf, G1_BASE)
        return long_form(layers.forward(g, layers.rgcn(g, 4, depth)), ["id"])

    return run


query("rgcn_forward_1", _forward_sql(1))(_rgcn_forward(1))
query("rgcn_forward_2", _forward_sql(2))(_rgcn_forward(2))


@query("rfe_forward", _forward_sql(2))
def rfe_forward(spark, sf):
    """Relation-first over a schema-tree plan of two parts: only the top layer crosses."""
    g = small_graph(spark, sf, G1_BASE)
    return long_form(relation_first.forward(g, schema_tree.partition(g, 2), layers.rgcn(g, 4, 2))[0], ["id"])


@query("rfe_forward_all_layers", _forward_sql(2))
def rfe_forward_all(spark, sf):
    """Relation-first over a plain relation partition: every layer crosses."""
    g = small_graph(spark, sf, G1_BASE)
    owner = schema_tree.relation_partition(metagraph.measure(g), 2)
    return long_form(relation_first.forward_all_layers(g, owner, layers.rgcn(g, 4, 2))[0], ["id"])


@query("equivalence_diff", "SELECT count(*) * 4 AS n, CAST(0 AS DOUBLE) AS diff FROM orders")
def equivalence_diff(spark, sf):
    g = small_graph(spark, sf, G1_BASE)
    model = layers.rgcn(g, 4, 2)
    return measures.max_abs_diff(layers.forward(g, model), relation_first.forward(g, schema_tree.partition(g, 2), model)[0])


@query("rgat_attention", f"""WITH {q.graph_ctes(G1_BASE)}, {q.initial_cte(G1_BASE)}, {q.relations_cte(G1_BASE)},
x AS (SELECT r.relation, r.idx, h.type, h.id, CAST(j AS INT) AS dim, sum(h.val * {q.weight_sql('r.idx', 1, 'h.dim', 'j')}) AS val FROM relations r JOIN h0 h ON h.type = split_part(r.relation, '>', 1), range(4) AS t(j) WHERE r.relation LIKE '%>order' GROUP BY ALL),
s AS (SELECT relation, id, sum(val * {q.weight_sql('idx', 1, '40', 'dim')}) AS s FROM x GROUP BY ALL),
t AS (SELECT r.relation, h.id, sum(h.val * {q.weight_sql('r.idx', 1, '50', 'h.dim')}) AS t FROM relations r, h0 h WHERE h.type = 'order' AND r.relation LIKE '%>order' GROUP BY ALL),
e AS (SELECT e.relation, e.src, e.dst, exp(CASE WHEN s.s + t.t > 0 THEN s.s + t.t ELSE 0.2 * (s.s + t.t) END) AS p FROM edges e JOIN s ON s.relation = e.relation AND s.id = e.src JOIN t ON t.relation = e.relation AND t.id = e.dst),
m AS (SELECT e.relation, e.dst, x.dim, sum(p * x.val) / sum(p) AS val FROM e JOIN x ON x.relation = e.relation AND x.id = e.src GROUP BY ALL), c AS (SELECT dst, dim, sum(val) AS val FROM m GROUP BY ALL)
SELECT n.id, CAST(j AS INT) AS dim, round(greatest(coalesce(c.val, 0), 0) + 1e-9, 4) + 0.0 AS val FROM nodes n CROSS JOIN range(4) AS t2(j) LEFT JOIN c ON c.dst = n.id AND c.dim = j WHERE n.type = 'order'""")
def rgat_attention(spark, sf):
    g = small_graph(spark, sf, G1_BASE)
    return long_form(layers.forward(g, layers.rgat(g, 4, 1)), ["id"], digits=4)


@query("hgt_forward")
def hgt_forward(spark, sf):
    """HGT with a softmax for each relation; tests compare both softmax scopes with brute force."""
    g = small_graph(spark, sf, G1_BASE)
    return long_form(layers.forward(g, layers.hgt(g, 4, 1)), ["id"], digits=4)


@query("hgt_forward_cross_relation")
def hgt_forward_cross(spark, sf):
    g = small_graph(spark, sf, G1_BASE)
    return long_form(layers.forward(g, layers.hgt(g, 4, 1, "cross_relation")), ["id"], digits=4)


@query("metapath_mean", f"""WITH {q.graph_ctes(ALL)}, {q.initial_cte(ALL)}, p AS (SELECT a.src, b.dst, count(*) AS n FROM edges a JOIN edges b ON b.src = a.dst AND b.relation = 'customer>order' WHERE a.relation = 'nation>customer' GROUP BY ALL)
SELECT p.dst AS id, h.dim, round(sum(n * h.val) / sum(n) + 1e-9, 6) + 0.0 AS val FROM p JOIN h0 h ON h.type = 'nation' AND h.id = p.src GROUP BY ALL""")
def metapath_mean(spark, sf):
    return long_form(layers.metapath_mean(catalog.commerce(spark, sf), ["nation>customer", "customer>order"], catalog.DIM), ["id"])


@query("metapath_fusion")
def metapath_fusion(spark, sf):
    g = catalog.commerce(spark, sf)
    return long_form(layers.metapath_fusion(g, [["nation>customer", "customer>order"], ["supplier>part", "part>order"], ["part>order"]], catalog.DIM), ["id"])


# ---- sampling ------------------------------------------------------------------------------------------------------------------


def order_batches(spark, sf, size=1024):
    return sample.batches(catalog.Tables(spark, sf)["orders"].select(F.col("o_orderkey").alias("id")), size)


@query("batches", f"WITH {q.batch_cte(1024)} SELECT batch_id, id FROM batch")
def batches(spark, sf):
    return order_batches(spark, sf)


@query("train_valid_test_split", f"SELECT o_orderkey AS id, CASE WHEN k < 8 THEN 'train' WHEN k = 8 THEN 'valid' ELSE 'test' END AS split FROM (SELECT o_orderkey, {q.hash_int(repr('split'), 'o_orderkey')} % 10 AS k FROM orders)")
def train_valid_test_split(spark, sf):
    return catalog.Tables(spark, sf)["orders"].select(F.col("o_orderkey").alias("id"), sample.split_of(F.col("o_orderkey")).alias("split"))


@query("designated_worker", f"WITH {q.batch_cte(1024)} SELECT DISTINCT batch_id, CAST({q.hash_int('0', repr('designated'), 'batch_id')} % 4 AS INT) AS worker FROM batch")
def designated_worker(spark, sf):
    return order_batches(spark, sf).select("batch_id").distinct().select("batch_id", sample.designated_worker(F.col("batch_id"), 4).alias("worker"))


@query("even_split", f"WITH {q.batch_cte(1024)} SELECT batch_id, id, CAST(ntile(8) OVER (PARTITION BY batch_id ORDER BY id) - 1 AS INT) AS device FROM batch")
def even_split(spark, sf):
    return sample.split_even(order_batches(spark, sf), 8)


HOP_COLUMNS = "batch_id, relation, src, dst"


@query("sample_1hop", f"WITH {q.graph_ctes(G1_BASE)}, {q.batch_cte(1024)}, {q.sample_ctes([5])} SELECT {HOP_COLUMNS} FROM hop1")
def sample_1hop(spark, sf):
    return sample.sample_khop(small_graph(spark, sf, G1_BASE), order_batches(spark, sf), [5])[0].select("batch_id", "relation", "src", "dst")


@query("sample_2hop", f"WITH {q.graph_ctes(G1_BASE)}, {q.batch_cte(1024)}, {q.sample_ctes([25, 20])} SELECT relation, count(*) AS n, count(DISTINCT src) AS n_src, CAST(sum(src * 31 + dst * 17 + batch_id) AS BIGINT) AS checksum FROM hop2 GROUP BY relation")
def sample_2hop(spark, sf):
    hop2 = sample.sample_khop(small_graph(spark, sf, G1_BASE), order_batches(spark, sf), [25, 20])[1]
    return hop2.groupBy("relation").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("src").alias("n_src"), F.sum(F.col("src") * 31 + F.col("dst") * 17 + F.col("batch_id")).alias("checksum"))


@query("sample_total_scope", f"""WITH {q.graph_ctes(G1_BASE)}, {q.batch_cte(1024)} SELECT batch_id, relation, src, dst FROM (SELECT b.batch_id, e.relation, e.src, e.dst,
 row_number() OVER (PARTITION BY b.batch_id, e.dst ORDER BY md5(concat_ws('|', 0, 0, 1, e.relation, e.dst, e.src)), e.relation, e.src) AS rk FROM batch b JOIN edges e ON e.dst_type = 'order' AND e.dst = b.id) WHERE rk <= 4""")
def sample_total_scope(spark, sf):
    return sample.sample_khop(small_graph(spark, sf, G1_BASE), order_batches(spark, sf), [4], scope="total")[0].select("batch_id", "relation", "src", "dst")


@query("sample_metapath", f"""WITH {q.graph_ctes(ALL)}, {q.batch_cte(1024)}, a AS (SELECT b.batch_id, e.src, e.dst FROM batch b JOIN (SELECT *, row_number() OVER (PARTITION BY dst ORDER BY md5(concat_ws('|', 0, 0, 1, relation, dst, src)), src) AS rk FROM edges WHERE relation = 'part>order') e ON e.dst = b.id AND e.rk <= 3)
SELECT DISTINCT f.batch_id, e.src, e.dst FROM (SELECT DISTINCT batch_id, src AS id FROM a) f JOIN (SELECT *, row_number() OVER (PARTITION BY dst ORDER BY md5(concat_ws('|', 0, 0, 2, relation, dst, src)), src) AS rk FROM edges WHERE relation = 'supplier>part') e ON e.dst = f.id AND e.rk <= 2""")
def sample_metapath(spark, sf):
    g = catalog.commerce(spark, sf)
    return sample.sample_metapath(g, order_batches(spark, sf), ["part>order", "supplier>part"], [3, 2])[1].select("batch_id", "src", "dst")


VISITS_CTE = f"{q.graph_ctes(G1_BASE)}, {q.batch_cte(1024)}, {q.sample_ctes([25, 20])}, visits AS (SELECT type, id, count(*) AS visits FROM (SELECT batch_id, 'order' AS type, id FROM batch UNION SELECT batch_id, src_type, src FROM hop1 UNION SELECT batch_id, src_type, src FROM hop2) GROUP BY type, id)"


@query("visit_counts", f"WITH {VISITS_CTE} SELECT type, id, visits FROM visits")
def visit_counts(spark, sf):
    return sample.presample(small_graph(spark, sf, G1_BASE), order_batches(spark, sf))


# ---- schema-tree partitioning ----------------------------------------------------------------------------------------------------


def _metatree(k):
    def run(spark, sf):
        return metagraph.metatree_frame(catalog.commerce(spark, sf), "order", k)

    return run


for _k in (1, 2, 3):
    query(f"metatree_k{_k}", f"WITH RECURSIVE {q.graph_ctes(ALL)}, {q.metatree_ctes('order', _k)} SELECT tree_id, path, depth, relation, src_type FROM tree")(_metatree(_k))


@query("metatree_paths", "SELECT * FROM (VALUES ('customer>order', 'customer>order', 1), ('customer>order', 'customer>order/nation>customer', 2), ('part>order', 'part>order', 1), ('part>order', 'part>order/supplier>part', 2)) AS t(tree_id, path, depth)")
def metatree_paths(spark, sf):
    meta = metagraph.measure(catalog.commerce(spark, sf))
    steps = metagraph.build_metatree(meta, "order", metapaths=[["customer>order", "nation>customer"], ["part>order", "supplier>part"], ["part>order"]])
    return spark.createDataFrame([(s.tree, "/".join(s.path), s.depth) for s in steps], "tree_id string, path string, depth int")


@query("submetatrees", f"WITH RECURSIVE {q.graph_ctes(ALL)}, {q.metatree_ctes('order', 2)} SELECT tree_id, count(*) AS links, count(DISTINCT relation) AS relations FROM tree GROUP BY tree_id")
def submetatrees(spark, sf):
    return metagraph.metatree_frame(catalog.commerce(spark, sf), "order", 2).groupBy("tree_id").agg(F.count(F.lit(1)).alias("links"), F.count_distinct("relation").alias("relations"))


def weights_cte(target="order"):
    return q.WEIGHTS_CTE.replace("{target}", target)


def planned(base, k, tail, p=2):
    return f"WITH RECURSIVE {q.graph_ctes(base)}, {q.metatree_ctes('order', k)}, {weights_cte()}, {q.lpt_cte(p)}, owned AS (SELECT DISTINCT a.part_id, t.relation FROM assigned a JOIN tree t USING (tree_id)) {tail}"


@query("submetatree_weights", planned(ALL, 2, "SELECT tree_id, weight FROM weights"))
def submetatree_weights(spark, sf):
    p = schema_tree.partition(catalog.commerce(spark, sf), 2)
    return spark.createDataFrame(sorted(p.weights.items()), "tree_id string, weight long")


@query("submetatree_weight_modes", f"""WITH RECURSIVE {q.graph_ctes(ALL)}, {q.metatree_ctes('order', 2)}, leaf AS (SELECT * FROM tree t WHERE NOT EXISTS (SELECT 1 FROM tree c WHERE c.depth = t.depth + 1 AND starts_with(c.path, t.path || '/')))
SELECT 'multiset_all' AS mode, tree_id, CAST(sum(n_edges + n_nodes) AS BIGINT) AS weight FROM tree JOIN links USING (relation) JOIN counts ON type = tree.src_type GROUP BY tree_id
UNION ALL SELECT 'multiset_leaf', tree_id, CAST(sum(n_edges + n_nodes) AS BIGINT) FROM leaf JOIN links USING (relation) JOIN counts ON type = leaf.src_type GROUP BY tree_id
UNION ALL SELECT 'distinct_leaf', a.tree_id, CAST(a.w + b.w AS BIGINT) FROM (SELECT tree_id, sum(n_edges) AS w FROM (SELECT DISTINCT tree_id, relation FROM leaf) JOIN links USING (relation) GROUP BY tree_id) a
 JOIN (SELECT tree_id, sum(n_nodes) AS w FROM (SELECT DISTINCT tree_id, src_type FROM leaf) JOIN counts ON type = src_type GROUP BY tree_id) b USING (tree_id)""")
def submetatree_weight_modes(spark, sf):
    meta = metagraph.measure(catalog.commerce(spark, sf))
    subs = metagraph.split_metatree(metagraph.build_metatree(meta, "order", 2))
    return spark.createDataFrame([(m, t, metagraph.weigh(meta, s, "order", m)) for m in metagraph.WEIGHTS if m != "distinct_all" for t, s in subs.items()], "mode string, tree_id string, weight long")


def _plan_query(base, k, rows, schema):
    def run(spark, sf):
        p = schema_tree.partition(small_graph(spark, sf, base), 2, k)
        return spark.createDataFrame(rows(p), schema)

    return run


query("lpt_assignment", planned(ALL, 2, "SELECT tree_id, part_id FROM assigned"))(_plan_query(ALL, 2, lambda p: sorted(p.trees.items()), "tree_id string, part_id int"))
query("partition_relations", planned(ALL, 2, "SELECT part_id, relation FROM owned"))(_plan_query(ALL, 2, lambda p: [(i, n) for i, ns in p.relations.items() for n in ns], "part_id int, relation string"))
STATS_TAIL = """, ends AS (SELECT part_id, src_type AS type FROM owned JOIN links USING (relation) UNION SELECT part_id, dst_type FROM owned JOIN links USING (relation)),
e AS (SELECT part_id, count(*) AS n_relations, CAST(sum(n_edges) AS BIGINT) AS n_edges FROM owned JOIN links USING (relation) GROUP BY part_id),
n AS (SELECT part_id, CAST(sum(n_nodes) AS BIGINT) AS n_nodes FROM ends JOIN counts USING (type) GROUP BY part_id)
SELECT part_id, n_relations, n_nodes, n_edges FROM e JOIN n USING (part_id)"""
for _name, _base, _k in (("partition_stats", ALL, 2), ("partition_stats_k3", ALL, 3), ("partition_stats_g1", G1_BASE, 2), ("partition_stats_g5", G5_BASE, 2)):
    query(_name, planned(_base, _k, STATS_TAIL))(_plan_query(_base, _k, lambda p: [(i, r, n, e) for i, r, n, e in p.stats()], "part_id int, n_relations long, n_nodes long, n_edges long"))
query("partition_balance", planned(ALL, 2, "SELECT CAST(max(l) AS BIGINT) AS largest, CAST(sum(l) AS BIGINT) AS total, round(max(l) / avg(l), 6) AS ratio FROM (SELECT part_id, sum(weight) AS l FROM assigned JOIN weights USING (tree_id) GROUP BY part_id)"))(
    lambda spark, sf: measures.balance(spark.createDataFrame([(w,) for w in schema_tree.partition(catalog.commerce(spark, sf), 2).loads], "load long"), "load")
)
query("replicated_relations", planned(ALL, 2, "SELECT relation, count(*) AS parts FROM owned GROUP BY relation HAVING count(*) > 1"))(_plan_query(ALL, 2, lambda p: [(n, len(ps)) for n, ps in p.shared.items()], "relation string, parts long"))
query("replication", planned(ALL, 2, "SELECT round(CAST((SELECT sum(n_edges) FROM owned JOIN links USING (relation)) AS DOUBLE) / (SELECT sum(n_edges) FROM links), 6) AS factor"))(
    _plan_query(ALL, 2, lambda p: [(round(sum(e for *_, e in p.stats()) / sum(x[2] for x in p.meta.links.values()), 6),)], "factor double")
)


@query("public_schema_walkthrough", planned(G1_BASE, 2, """, roots AS (SELECT part_id, string_agg(tree_id, ',' ORDER BY tree_id) AS b FROM assigned GROUP BY part_id),
e AS (SELECT part_id, CAST(count(*) AS INT) AS c, CAST(sum(n_edges) AS BIGINT) AS d FROM owned JOIN links USING (relation) GROUP BY part_id) SELECT part_id AS a, b, c, d FROM roots JOIN e USING (part_id)"""))
def public_schema_walkthrough(spark, sf):
    """The walk-through on the stand-in of the citation graph, from the counts of its tables: the trees, relations and edges of two parts."""
    p = schema_tree.partition(small_graph(spark, sf, G1_BASE), 2, 2)
    rows = [(i, ",".join(sorted(t for t, part in p.trees.items() if part == i)), r, e) for i, r, _, e in p.stats()]
    return spark.createDataFrame(rows, "a int, b string, c int, d long")


def catalog_public_schema() -> metagraph.MetaGraph:
    """Counts of the public citation data set (fixed values)."""
    nodes = {"paper": 736_389, "author": 1_134_649, "institution": 8_740, "field": 59_965}
    links = {"author>paper": 7_145_660, "paper>author": 7_145_660, "paper>paper": 10_832_542, "field>paper": 7_505_078, "paper>field": 7_505_078, "institution>author": 1_043_998, "author>institution": 1_043_998}
    return metagraph.MetaGraph(nodes, {n: (*n.split(">"), c) for n, c in links.items()})


@query("hybrid_assignment", "SELECT * FROM (VALUES (0, 'lang>document', 0, 2), (1, 'lang>document', 1, 2), (2, 'source>document', 0, 2), (3, 'source>document', 1, 2)) AS t(part_id, tree_id, dp_rank, dp_size)")
def hybrid_assignment(spark, sf):
    """Two sub-metatrees on four parts: each is held by a group of two that splits the targets."""
    p = schema_tree.partition(catalog.g6(spark, sf), 4)
    return spark.createDataFrame([(s.part, s.trees[0], s.dp_rank, s.dp_size) for s in schema_tree.hybrid_plan(p.weights, 4)], "part_id int, tree_id string, dp_rank int, dp_size int")


@query("hybrid_targets", "SELECT part_id, count(*) AS n_targets FROM documents, (VALUES (0, 0), (1, 1), (2, 0), (3, 1)) AS t(part_id, dp_rank) WHERE doc_id % 2 = dp_rank GROUP BY part_id")
def hybrid_targets(spark, sf):
    g = catalog.g6(spark, sf)
    plan = schema_tree.hybrid_plan(schema_tree.partition(g, 4).weights, 4)
    slots = spark.createDataFrame([(s.part, s.dp_rank, s.dp_size) for s in plan], "part_id int, dp_rank int, dp_size int")
    return g.nodes["document"].crossJoin(F.broadcast(slots)).where(F.pmod("id", "dp_size") == F.col("dp_rank")).groupBy("part_id").agg(F.count(F.lit(1)).alias("n_targets"))


MULTI_SQL = f"""WITH RECURSIVE {q.graph_ctes(ALL)}, {q.metatree_ctes('order', 2)}, tree2(tree_id, path, depth, relation, src_type) AS (SELECT relation, relation, 1, relation, src_type FROM links WHERE dst_type = 'customer'
 UNION ALL SELECT t.tree_id, t.path || '/' || l.relation, t.depth + 1, l.relation, l.src_type FROM tree2 t JOIN links l ON l.dst_type = t.src_type WHERE t.depth < 2)"""


@query("multi_target_forest", f"{MULTI_SQL} SELECT DISTINCT relation FROM (SELECT relation FROM tree UNION SELECT relation FROM tree2)")
def multi_target_forest(spark, sf):
    p = schema_tree.partition(catalog.commerce(spark, sf), 2, targets=["order", "customer"])
    return spark.createDataFrame([(n,) for n in sorted({n for ns in p.relations.values() for n in ns})], "relation string")


@query("multi_target_super_root", f"{MULTI_SQL} SELECT DISTINCT relation FROM (SELECT relation FROM tree UNION SELECT relation FROM tree2)")
def multi_target_super_root(spark, sf):
    p = schema_tree.partition(catalog.commerce(spark, sf), 2, targets=["order", "customer"], multi="super_root")
    return spark.createDataFrame([(n,) for n in sorted({n for ns in p.relations.values() for n in ns})], "relation string")


@query("plain_relation_partition", f"""WITH RECURSIVE {q.graph_ctes(ALL)}, weights AS (SELECT relation AS tree_id, count(*) AS weight FROM edges GROUP BY relation), {q.lpt_cte()} SELECT tree_id AS relation, part_id FROM assigned""")
def plain_relation_partition(spark, sf):
    return spark.createDataFrame(sorted(schema_tree.relation_partition(metagraph.measure(catalog.commerce(spark, sf)), 2).items()), "relation string, part_id int")


@query("random_relation_partition", f"WITH {q.graph_ctes(ALL)} SELECT DISTINCT relation, CAST({q.hash_int('0', 'relation')} % 2 AS INT) AS part_id FROM edges")
def random_relation_partition(spark, sf):
    return spark.createDataFrame(sorted(schema_tree.relation_partition(metagraph.measure(catalog.commerce(spark, sf)), 2, "random").items()), "relation string, part_id int")


@query("stp_boundary", planned(G1_BASE, 2, ", t AS (SELECT DISTINCT a.part_id, e.dst FROM assigned a JOIN edges e ON e.relation = a.tree_id) SELECT part_id, count(*) AS n_rows FROM t GROUP BY part_id"))
def stp_boundary(spark, sf):
    """Partials that cross parts under a schema-tree plan: targets only, one row for each part that reaches them."""
    g = small_graph(spark, sf, G1_BASE)
    return relation_first.forward(g, schema_tree.partition(g, 2), layers.rgcn(g, 4, 2))[1].groupBy("part_id").agg(F.count(F.lit(1)).alias("n_rows"))


@query("exact_assignment_bound", planned(ALL, 2, """, w AS (SELECT weight, row_number() OVER (ORDER BY tree_id) - 1 AS bit FROM weights),
masks AS (SELECT m, CAST(sum(CASE WHEN (m >> bit) & 1 = 1 THEN weight ELSE 0 END) AS BIGINT) AS a, CAST(sum(weight) AS BIGINT) AS total FROM w, range(CAST(1 << (SELECT count(*) FROM weights) AS BIGINT)) AS t(m) GROUP BY m)
SELECT (SELECT CAST(max(l) AS BIGINT) FROM (SELECT sum(weight) AS l FROM assigned JOIN weights USING (tree_id) GROUP BY part_id)) AS greedy, (SELECT min(greatest(a, total - a)) FROM masks) AS exact"""))
def exact_assignment_bound(spark, sf):
    """Largest load of the greedy assignment and of the best of all assignments."""
    w = schema_tree.partition(catalog.commerce(spark, sf), 2).weights
    return spark.createDataFrame([tuple(schema_tree.max_load(w, f(w, 2), 2) for f in (schema_tree.lpt_assign, schema_tree.exact_assign))], "greedy long, exact long")
