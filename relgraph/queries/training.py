"""Queries of the optimizer, the loss and training."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..catalog import G1_BASE, G5_BASE
from ..exec import train as tr
from ..functions.vectors import long_form, weight_matrix, zeros
from ..layers import forward, rgcn
from ..partition import schema_tree
from ..registry import query
from . import sqltext as q
from .methods import small_graph


@query("adam_step", f"""WITH {q.nodes_cte(['part'])}, {q.initial_cte(('part>order',)).replace("WHEN 'order'", "WHEN 'none'")}, g AS (SELECT id, dim, val, val * 2 AS g FROM h0 WHERE type = 'part')
SELECT id, dim, round(CASE WHEN id % 2 = 0 THEN val - 0.01 * g / (sqrt(g * g) + 1e-8) ELSE val END + 1e-9, 6) + 0.0 AS val FROM g""")
def adam_step(spark, sf):
    """First Adam step on the even rows; the others stay as they are."""
    g = small_graph(spark, sf, G1_BASE)
    rows = g.initial("part").select("id", F.col("h").alias("w"), zeros(4).alias("m"), zeros(4).alias("v"))
    grads = g.initial("part").where("id % 2 = 0").select("id", F.transform("h", lambda x: x * 2).alias("g"))
    return long_form(tr.adam_rows(rows, grads).select("id", F.col("w").alias("h")), ["id"])


def predicted(vector: str) -> Column:
    """The first of the largest dimensions by nine digits.  Many values are fractions that tie at the tenth; the shift keeps the last bit of a sum from deciding them."""
    rounded = F.transform(vector, lambda x: F.round(x + 1e-13, 9))
    return F.array_position(rounded, F.array_max(rounded)) - 1


@query("accuracy", f"""WITH {q.graph_ctes(G1_BASE)}, {q.initial_cte(G1_BASE)}, {q.relations_cte(G1_BASE)}, {q.rgcn_cte(G1_BASE, 1)},
best AS (SELECT id, arg_max(dim, (round(val, 9), -dim)) AS predicted FROM h1 WHERE type = 'order' GROUP BY id)
SELECT count(*) AS n, count(*) FILTER (WHERE predicted = (CAST(substr(o_orderpriority, 1, 1) AS INT) - 1) % 4) AS hits FROM best JOIN orders ON o_orderkey = id""")
def accuracy(spark, sf):
    """Share of targets whose largest output dimension is their label (mod 4)."""
    g = small_graph(spark, sf, G1_BASE)
    out = forward(g, rgcn(g, 4, 1)).select("id", predicted("h").alias("predicted")).join(g.labels, "id")
    return out.agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("predicted") == F.col("label") % 4).alias("hits"))


LOSS_SQL = f"""WITH {q.graph_ctes(G5_BASE)}, {q.initial_cte(G5_BASE)}, {q.relations_cte(G5_BASE)}, {q.rgcn_cte(G5_BASE, 2)},
z AS (SELECT h.id, CAST(j AS INT) AS class, sum(h.val * {q.weight_sql('99', 9, 'h.dim', 'j')}) AS z FROM h2 h, range(5) AS t(j) WHERE h.type = 'order' GROUP BY ALL),
l AS (SELECT z.id, ln(sum(exp(z))) - max(z) FILTER (WHERE class = CAST(substr(o_orderpriority, 1, 1) AS INT) - 1) AS loss FROM z JOIN orders ON o_orderkey = z.id GROUP BY z.id, o_orderpriority)
SELECT execution, count(*) AS targets, round(avg(loss), 9) AS loss FROM l, (VALUES ('fetch_first'), ('relation_first')) AS t(execution) GROUP BY execution"""


@query("training_loss", LOSS_SQL)
def training_loss(spark, sf):
    """Loss over all targets of both executions; tests compare every gradient too."""
    g = small_graph(spark, sf, G5_BASE)
    model = rgcn(g, 4, 2)
    p = tr.Parameters(dict(model.params), weight_matrix(99, 9, 4, 5))
    rows = []
    for name, plan in (("fetch_first", None), ("relation_first", schema_tree.partition(g, 2))):
        step = tr.forward_backward(g, g.labels, p, 4, 5, plan)
        rows.append((name, g.labels.count(), round(step.loss, 9)))
    return spark.createDataFrame(rows, "execution string, targets long, loss double")
