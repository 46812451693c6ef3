"""Sources and sinks: file formats, partition pruning, bucketed tables and a Python data source of relation slices."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from ..catalog import EDGE_SQL, commerce, edges_cte
from ..operators.relational import q
from ..registry import query
from .folders import ensure_checkpoint_dir

ORDERS_SQL = "SELECT o_orderkey, o_custkey, o_orderstatus FROM orders"
ORDERS_SCHEMA = "o_orderkey long, o_custkey long, o_orderstatus string"


def scratch(spark: SparkSession, name: str) -> str:
    return f"{ensure_checkpoint_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


@q("scan_parquet_counts", "SELECT count(*) AS n, CAST(sum(o_orderkey) AS BIGINT) AS keys FROM orders")
def scan_parquet_counts(t):
    return t["orders"].agg(F.count(F.lit(1)).alias("n"), F.sum("o_orderkey").alias("keys"))


def _round_trip(fmt: str):
    def run(t):
        path = scratch(t.spark, fmt)
        t["orders"].select("o_orderkey", "o_custkey", "o_orderstatus").write.format(fmt).save(path)
        return t.spark.read.schema(ORDERS_SCHEMA).format(fmt).load(path)

    return run


for _fmt in ("csv", "json", "orc"):
    q(f"scan_{_fmt}_roundtrip", ORDERS_SQL)(_round_trip(_fmt))


@q("scan_text_roundtrip", "SELECT CAST(o_orderkey AS VARCHAR) || ' ' || o_orderstatus AS value FROM orders")
def scan_text_roundtrip(t):
    path = scratch(t.spark, "text")
    t["orders"].select(F.concat_ws(" ", "o_orderkey", "o_orderstatus").alias("value")).write.text(path)
    return t.spark.read.text(path)


@q("scan_partition_pruned", f"WITH {edges_cte(tuple(EDGE_SQL))} SELECT src, dst FROM edges WHERE relation = 'part>order'")
def scan_partition_pruned(t):
    """Edges in a directory for each relation: a filter on the relation opens one directory."""
    path = scratch(t.spark, "edges")
    g = commerce(t.spark, t.dir)
    g.long_edges().select("relation", "src", "dst").write.partitionBy("relation").parquet(path)
    return t.spark.read.parquet(path).where(F.col("relation") == "part>order").select("src", "dst")


@q("bucketed_join", "SELECT c_nationkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_nationkey")
def bucketed_join(t):
    """Both sides bucketed alike by the join key: no exchange on either."""
    name = f"rg_{uuid.uuid4().hex[:12]}"
    path = scratch(t.spark, "bucketed")
    t["orders"].select(F.col("o_custkey").alias("k"), "o_orderkey").write.bucketBy(8, "k").sortBy("k").option("path", f"{path}/o").saveAsTable(f"{name}_o")
    t["customer"].select(F.col("c_custkey").alias("k"), "c_nationkey").write.bucketBy(8, "k").sortBy("k").option("path", f"{path}/c").saveAsTable(f"{name}_c")
    return t.spark.table(f"{name}_o").join(t.spark.table(f"{name}_c").hint("MERGE"), "k").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n"))


class SlicePartition(InputPartition):
    def __init__(self, relation: str, file: str):
        self.relation, self.file = relation, file


class RelationReader(DataSourceReader):
    """Reads relation slices written as Parquet directories; a partition for each file."""

    def __init__(self, options: dict):
        self.path, self.wanted = options["path"], {r for r in options.get("relations", "").split(",") if r}

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs
        from urllib.parse import unquote

        files, root = fs.FileSystem.from_uri(self.path)
        out = []
        for f in files.get_file_info(fs.FileSelector(root, recursive=True)):
            if f.path.endswith(".parquet"):
                relation = unquote(next(p for p in f.path.split("/") if p.startswith("relation="))[len("relation=") :])
                if not self.wanted or relation in self.wanted:
                    out.append(SlicePartition(relation, f.path))
        return out or [SlicePartition("", "")]

    def read(self, partition: SlicePartition) -> Iterator:
        if not partition.file:
            return
        import pyarrow as pa
        import pyarrow.parquet as pq
        from pyarrow import fs

        files, _ = fs.FileSystem.from_uri(self.path)
        with files.open_input_file(partition.file) as f:
            for batch in pq.ParquetFile(f).iter_batches(columns=["src", "dst"]):
                yield pa.RecordBatch.from_arrays([pa.array([partition.relation] * len(batch)), *batch.columns], ["relation", "src", "dst"])


class RelationSource(DataSource):
    """``spark.read.format("relgraph_edges").option("path", uri).option("relations", "a>b,c>d")``."""

    @classmethod
    def name(cls) -> str:
        return "relgraph_edges"

    def schema(self) -> str:
        return "relation string, src long, dst long"

    def reader(self, schema: StructType) -> RelationReader:
        return RelationReader(dict(self.options))


@q("source_relation_slices", f"WITH {edges_cte(tuple(EDGE_SQL))} SELECT relation, src, dst FROM edges WHERE relation IN ('nation>customer', 'region>nation')")
def source_relation_slices(t):
    path = scratch(t.spark, "slices")
    commerce(t.spark, t.dir).long_edges().select("relation", "src", "dst").where(F.col("relation").isin("nation>customer", "region>nation", "supplier>nation")).write.partitionBy("relation").parquet(path)
    t.spark.dataSource.register(RelationSource)
    return t.spark.read.format("relgraph_edges").option("path", path if "://" in path else f"file://{path.removeprefix('file:')}").option("relations", "nation>customer,region>nation").load()


def materialized(spark: SparkSession, sf: str) -> DataFrame:
    """A plan's partitions written and read back: edges of each part."""
    from ..partition import schema_tree

    g = commerce(spark, sf)
    plan = schema_tree.partition(g, 2)
    path = scratch(spark, "parts")
    schema_tree.materialize(g, plan, path, physical=True)
    return spark.read.parquet(path).groupBy("part_id", "relation").agg(F.count(F.lit(1)).alias("n_edges"))


def _register_materialized() -> None:
    from ..queries.methods import ALL, planned

    query("materialized_partitions", planned(ALL, 2, "SELECT part_id, relation, n_edges FROM owned JOIN links USING (relation)"))(materialized)


_register_materialized()
