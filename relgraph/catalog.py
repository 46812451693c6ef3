"""The stand-in graphs over the given tables.

``commerce`` has 7 types and 17 relations; G1 to G6 repeat the pattern of node types, features and relations of the five public
graphs and of a graph with few relations.  ``EDGE_SQL`` states the relations as SQL for oracles.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .graph import HeteroGraph, NodeType, Relation

DIM = 4
KEYS = {"order": ("orders", "o_orderkey"), "customer": ("customer", "c_custkey"), "part": ("part", "p_partkey"), "supplier": ("supplier", "s_suppkey"), "nation": ("nation", "n_nationkey"), "region": ("region", "r_regionkey"), "event": ("events", "event_id")}

#: The base relations of the commerce graph as SQL; DuckDB oracles read these.
EDGE_SQL = {
    "customer>order": "SELECT o_custkey AS src, o_orderkey AS dst FROM orders",
    "part>order": "SELECT DISTINCT l_partkey AS src, l_orderkey AS dst FROM lineitem",
    "supplier>order": "SELECT DISTINCT l_suppkey AS src, l_orderkey AS dst FROM lineitem",
    "supplier>part": "SELECT DISTINCT l_suppkey AS src, l_partkey AS dst FROM lineitem",
    "nation>customer": "SELECT CAST(c_nationkey AS BIGINT) AS src, c_custkey AS dst FROM customer",
    "nation>supplier": "SELECT CAST(s_nationkey AS BIGINT) AS src, s_suppkey AS dst FROM supplier",
    "region>nation": "SELECT CAST(n_regionkey AS BIGINT) AS src, CAST(n_nationkey AS BIGINT) AS dst FROM nation",
    "event>customer": "SELECT event_id AS src, user_id AS dst FROM events WHERE user_id IN (SELECT c_custkey FROM customer)",
    "order>order": "SELECT last AS src, o_orderkey AS dst FROM (SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS last FROM orders) WHERE last IS NOT NULL",
}
G1_BASE = ("customer>order", "part>order", "supplier>order", "order>order")
G3_BASE = ("customer>order", "part>order", "supplier>order", "nation>customer", "nation>supplier", "region>nation", "event>customer")
G5_BASE = ("customer>order", "part>order", "order>order")


def edge_sql(base, reverses: bool = True) -> dict[str, str]:
    """Relation name -> SQL, with reverses as the graphs have them."""
    out = {}
    for name in base:
        out[name] = EDGE_SQL[name]
        s, d = name.split(">")
        if reverses and s != d:
            out[f"{d}>{s}"] = f"SELECT dst AS src, src AS dst FROM ({EDGE_SQL[name]})"
    return dict(sorted(out.items()))


def edges_cte(base, reverses: bool = True) -> str:
    """``edges(relation, src_type, dst_type, src, dst)`` for a WITH clause."""
    parts = [f"SELECT '{n}' AS relation, '{n.split('>')[0]}' AS src_type, '{n.split('>')[1]}' AS dst_type, src, dst FROM ({sql})" for n, sql in edge_sql(base, reverses).items()]
    return "edges AS (" + " UNION ALL ".join(parts) + ")"


def nodes_cte(types) -> str:
    parts = [f"SELECT '{t}' AS type, CAST({KEYS[t][1]} AS BIGINT) AS id FROM {KEYS[t][0]}" for t in sorted(types)]
    return "nodes AS (" + " UNION ALL ".join(parts) + ")"


def types_of(base) -> list[str]:
    return sorted({t for n in base for t in n.split(">")})


class Tables:
    """The tables of one scale factor, read once per name."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.dir, self._seen = spark, sf_dir, {}

    def __getitem__(self, name: str) -> DataFrame:
        if name not in self._seen:
            self._seen[name] = self.spark.read.parquet(f"{self.dir}/{name}.parquet")
        return self._seen[name]


def _pairs(frame: DataFrame, src: str, dst: str) -> DataFrame:
    return frame.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"))


#: Relations that are the distinct pairs of two columns of the lines.
LINES = {"part>order": ("l_partkey", "l_orderkey"), "supplier>order": ("l_suppkey", "l_orderkey"), "supplier>part": ("l_suppkey", "l_partkey")}


def base_edges(t: Tables) -> dict[str, Callable[[], DataFrame]]:
    orders = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return {
        "customer>order": lambda: _pairs(t["orders"], "o_custkey", "o_orderkey"),
        **{n: lambda columns=columns: _pairs(t["lineitem"], *columns).distinct() for n, columns in LINES.items()},
        "nation>customer": lambda: _pairs(t["customer"], "c_nationkey", "c_custkey"),
        "nation>supplier": lambda: _pairs(t["supplier"], "s_nationkey", "s_suppkey"),
        "region>nation": lambda: _pairs(t["nation"], "n_regionkey", "n_nationkey"),
        "event>customer": lambda: _pairs(t["events"].join(t["customer"].select(F.col("c_custkey").alias("user_id")), "user_id", "left_semi"), "event_id", "user_id"),
        "order>order": lambda: _pairs(t["orders"].withColumn("last", F.lag("o_orderkey").over(orders)).where("last IS NOT NULL"), "last", "o_orderkey"),
    }


def quantised(x: Column) -> Column:
    """k/64 as a double, so that sums do not depend on order."""
    return F.floor(x).cast("double") / 64.0


def one_hot(col: str, values: list[str]) -> list[Column]:
    return [F.when(F.col(col) == v, 1.0).otherwise(0.0) for v in values]


#: Values of category columns, in order (fixed values).
STATUSES = ["F", "O", "P"]
PRIORITIES = ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]


def static_features(t: Tables, type_name: str) -> DataFrame:
    """(id, feat) engineered from a table's own columns."""
    table, key = KEYS[type_name]
    frame = t[table]
    columns = {
        "order": lambda: [quantised(F.col("o_totalprice") / 1000), quantised(F.year("o_orderdate") - 1990), *one_hot("o_orderpriority", PRIORITIES)],
        "customer": lambda: [quantised(F.col("c_acctbal") / 100), *one_hot("c_mktsegment", SEGMENTS)],
        "part": lambda: [quantised(F.col("p_size")), quantised(F.col("p_retailprice") / 10)],
        "supplier": lambda: [quantised(F.col("s_acctbal") / 100)],
        "nation": lambda: [F.when(F.col("n_nationkey") == k, 1.0).otherwise(0.0) for k in range(25)],
        "region": lambda: [F.when(F.col("r_regionkey") == k, 1.0).otherwise(0.0) for k in range(5)],
        "event": lambda: [quantised(F.col("value")), quantised(F.hour("ts")), *[F.when(F.pmod(F.col("event_id"), F.lit(5)) == k, 1.0).otherwise(0.0) for k in range(5)]],
    }[type_name]()
    return frame.select(F.col(key).cast("long").alias("id"), F.array(*columns).alias("feat"))


WIDTHS = {"order": 7, "customer": 6, "part": 2, "supplier": 1, "nation": 25, "region": 5, "event": 7}


def plain_nodes(t: Tables, type_name: str) -> DataFrame:
    table, key = KEYS[type_name]
    return t[table].select(F.col(key).cast("long").alias("id"))


def vectors_by_id(t: Tables, type_name: str) -> DataFrame:
    """(id, feat) with the 64-float vector of ``id mod number of vectors``: a small dimension table, broadcast by Spark where it fits."""
    n = t["embeddings"].count()
    vec = t["embeddings"].select(F.col("vec_id").alias("v"), F.transform("embedding", lambda x: x.cast("double")).alias("feat"))
    return plain_nodes(t, type_name).withColumn("v", F.pmod("id", F.lit(n))).join(vec, "v").select("id", "feat")


def _graph(t: Tables, name: str, base, types: dict[str, NodeType], nodes: dict[str, DataFrame], target: str = "order", labels: DataFrame | None = None) -> HeteroGraph:
    made = base_edges(t)
    edges = {Relation(*n.split(">")): made[n]() for n in base}
    repeated = {Relation(*n.split(">")): _pairs(t["lineitem"], *LINES[n]) for n in base if n in LINES}
    lines = t["lineitem"].select(*[F.col(c).cast("long").alias(c) for c in sorted({c for ends in LINES.values() for c in ends})])
    scans = {Relation(*n.split(">")): (lines, *LINES[n]) for n in base if n in LINES}
    return HeteroGraph(t.spark, types, nodes, edges, target, labels, name, repeated=repeated, scans=scans).with_reverses()


def order_labels(t: Tables, kind: str) -> DataFrame:
    o = t["orders"]
    if kind == "priority":
        return o.select(F.col("o_orderkey").alias("id"), (F.substring("o_orderpriority", 1, 1).cast("int") - 1).alias("label"))
    if kind == "status":
        return o.select(F.col("o_orderkey").alias("id"), F.when(F.col("o_orderstatus") == "F", 1).otherwise(0).alias("label"))
    if kind == "price":
        return o.select(F.col("o_orderkey").alias("id"), F.least(F.floor(F.col("o_totalprice") / 50_000), F.lit(7)).cast("int").alias("label"))
    n = t["embeddings"].count()
    vec = t["embeddings"].select(F.col("vec_id").alias("v"), "label")
    return o.select(F.col("o_orderkey").alias("id"), F.pmod("o_orderkey", F.lit(n)).alias("v")).join(vec, "v").select("id", "label")


def commerce(spark: SparkSession, sf_dir: str) -> HeteroGraph:
    """All 7 types, all learnable with ``DIM`` dyadic numbers: the graph most oracles use."""
    t = Tables(spark, sf_dir)
    types = {n: NodeType(n, DIM, learnable=True) for n in types_of(EDGE_SQL)}
    return _graph(t, "commerce", EDGE_SQL, types, {n: plain_nodes(t, n) for n in types}, labels=order_labels(t, "priority"))


def g1(spark: SparkSession, sf_dir: str) -> HeteroGraph:
    """Only the target has features; self relation without reverse: 4 types, 7 relations."""
    t = Tables(spark, sf_dir)
    types = {n: NodeType(n, WIDTHS["order"] if n == "order" else 64, learnable=n != "order") for n in types_of(G1_BASE)}
    nodes = {n: static_features(t, "order") if n == "order" else plain_nodes(t, n) for n in types}
    return _graph(t, "G1", G1_BASE, types, nodes, labels=order_labels(t, "priority"))


def g2(spark: SparkSession, sf_dir: str) -> HeteroGraph:
    """No features, 8 types, 64 relations: line relations by return flag and status, events by type, customers by priority, and the rest."""
    t = Tables(spark, sf_dir)
    edges: dict[Relation, DataFrame] = {}
    repeated, scans = {}, {}
    li = t["lineitem"]
    for flag in ("A", "N", "R"):
        for status in ("F", "O"):
            part = li.where((F.col("l_returnflag") == flag) & (F.col("l_linestatus") == status))
            lines = part.select(*[F.col(c).cast("long").alias(c) for c in sorted({c for ends in LINES.values() for c in ends})])
            for src, dst, a, b in (("part", "order", "l_partkey", "l_orderkey"), ("supplier", "order", "l_suppkey", "l_orderkey"), ("supplier", "part", "l_suppkey", "l_partkey")):
                r = Relation(src, dst, flag + status)
                repeated[r], scans[r] = _pairs(part, a, b), (lines, a, b)
                edges[r] = repeated[r].distinct()
    kinds = sorted(r[0] for r in t["events"].select("event_type").distinct().collect())
    customers = t["customer"].select(F.col("c_custkey").alias("user_id"))
    for k in kinds:
        edges[Relation("event", "customer", k)] = _pairs(t["events"].where(F.col("event_type") == k).join(customers, "user_id", "left_semi"), "event_id", "user_id")
    for p in sorted(r[0] for r in t["orders"].select("o_orderpriority").distinct().collect()):
        edges[Relation("customer", "order", p[:1])] = _pairs(t["orders"].where(F.col("o_orderpriority") == p), "o_custkey", "o_orderkey")
    made = base_edges(t)
    for n in ("nation>customer", "nation>supplier", "region>nation"):
        edges[Relation(*n.split(">"))] = made[n]()
    brand = F.regexp_extract("p_brand", r"(\d+)", 1).cast("long")
    edges[Relation("brand", "part")] = t["part"].select(brand.alias("src"), F.col("p_partkey").cast("long").alias("dst"))
    types = {n: NodeType(n, 64, learnable=True) for n in (*KEYS, "brand")}
    nodes = {n: plain_nodes(t, n) for n in KEYS} | {"brand": t["part"].select(brand.alias("id")).distinct()}
    return HeteroGraph(spark, types, nodes, edges, "order", order_labels(t, "price"), "G2", repeated=repeated, scans=scans).with_reverses()


def g3(spark: SparkSession, sf_dir: str) -> HeteroGraph:
    """Every type has features, of very different widths: 7 types, 14 relations."""
    t = Tables(spark, sf_dir)
    types = {n: NodeType(n, WIDTHS[n] + (64 if n == "part" else 0)) for n in types_of(G3_BASE)}
    nodes = {n: static_features(t, n) for n in types}
    vec = vectors_by_id(t, "part").withColumnRenamed("feat", "vec")
    nodes["part"] = nodes["part"].join(vec, "id").select("id", F.concat("feat", "vec").alias("feat"))
    return _graph(t, "G3", G3_BASE, types, nodes, labels=order_labels(t, "status"))


def g4(spark: SparkSession, sf_dir: str) -> HeteroGraph:
    """Uniform wide features: 4 types, 7 relations."""
    t = Tables(spark, sf_dir)
    types = {n: NodeType(n, 64) for n in types_of(G1_BASE)}
    return _graph(t, "G4", G1_BASE, types, {n: vectors_by_id(t, n) for n in types}, labels=order_labels(t, "vector"))


def g5(spark: SparkSession, sf_dir: str) -> HeteroGraph:
    """Wide target, the others learnable and narrow: 3 types, 5 relations."""
    t = Tables(spark, sf_dir)
    types = {n: NodeType(n, 64, elem_bytes=2) if n == "order" else NodeType(n, 16, learnable=True, elem_bytes=2) for n in types_of(G5_BASE)}
    nodes = {n: vectors_by_id(t, n) if n == "order" else plain_nodes(t, n) for n in types}
    return _graph(t, "G5", G5_BASE, types, nodes, labels=order_labels(t, "vector"))


def g6(spark: SparkSession, sf_dir: str) -> HeteroGraph:
    """Documents with their source and language: few relations, hence the hybrid plan."""
    t = Tables(spark, sf_dir)
    d = t["documents"]
    source = F.regexp_extract("source", r"(\d+)", 1).cast("long")
    langs = F.array_position(F.array(*[F.lit(x) for x in ("de", "en", "es", "fr")]), F.col("lang")).cast("long")
    nodes = {
        "document": d.select(F.col("doc_id").alias("id"), F.array(quantised(F.col("n_chars") / 100)).alias("feat")),
        "source": d.select(source.alias("id")).distinct(),
        "lang": d.select(langs.alias("id")).distinct(),
    }
    types = {"document": NodeType("document", 1), "source": NodeType("source", 16, True), "lang": NodeType("lang", 16, True)}
    edges = {Relation("source", "document"): d.select(source.alias("src"), F.col("doc_id").alias("dst")), Relation("lang", "document"): d.select(langs.alias("src"), F.col("doc_id").alias("dst"))}
    labels = t["labels"].select(F.col("doc_id").alias("id"), F.col("quality").alias("label"))
    return HeteroGraph(spark, types, nodes, edges, "document", labels, "G6").with_reverses()


GRAPHS = {"commerce": commerce, "G1": g1, "G2": g2, "G3": g3, "G4": g4, "G5": g5, "G6": g6}
BASES = {"commerce": tuple(EDGE_SQL), "G1": G1_BASE, "G3": G3_BASE, "G4": G1_BASE, "G5": G5_BASE}
