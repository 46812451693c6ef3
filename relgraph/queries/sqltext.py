"""Pieces of oracle SQL: the graph, its initial vectors, layers and samples, stated in plain SQL."""

from __future__ import annotations

from ..catalog import DIM, edge_sql, edges_cte, nodes_cte, types_of
from ..functions.vectors import type_code


def hash_int(*parts: str) -> str:
    return f"CAST('0x' || substr(md5(concat_ws('|', {', '.join(parts)})), 1, 8) AS BIGINT)"


def initial_cte(base, dim: int = DIM) -> str:
    """``h0(type, id, dim, val)``: the deterministic vectors of every node."""
    codes = " ".join(f"WHEN '{t}' THEN {type_code(t)}" for t in types_of(base))
    return f"h0 AS (SELECT type, id, CAST(d AS INT) AS dim, ((id * (3 + 2 * (d % 8)) + (CASE type {codes} END) + 7 * d) % 17 - 8) / CAST(64 AS DOUBLE) AS val FROM nodes, range({dim}) AS t(d))"


def relations_cte(base) -> str:
    rows = ", ".join(f"('{n}', {i})" for i, n in enumerate(edge_sql(base)))
    return f"relations(relation, idx) AS (VALUES {rows})"


def weight_sql(rel: str, layer: int, i: str, j: str) -> str:
    return f"((31 * ({i}) + 17 * ({j}) + 7 * ({rel}) + 3 * {layer}) % 13 - 6) / CAST(64 AS DOUBLE)"


def rgcn_cte(base, layers: int, hidden: int = 4) -> str:
    """``h1``.. ``hL``: mean for each relation, linear map, sum over relations, ReLU; zeros where nothing comes in."""
    out = []
    for k in range(1, layers + 1):
        out.append(f"""agg{k} AS (SELECT e.relation, e.dst_type AS type, e.dst AS id, h.dim, avg(h.val) AS val FROM edges e JOIN h{k - 1} h ON h.type = e.src_type AND h.id = e.src GROUP BY ALL),
sum{k} AS (SELECT a.type, a.id, CAST(j AS INT) AS dim, sum(a.val * {weight_sql('r.idx', k, 'a.dim', 'j')}) AS val FROM agg{k} a JOIN relations r USING (relation), range({hidden}) AS t(j) GROUP BY ALL),
h{k} AS (SELECT n.type, n.id, CAST(j AS INT) AS dim, greatest(coalesce(s.val, 0), 0) AS val FROM nodes n CROSS JOIN range({hidden}) AS t(j) LEFT JOIN sum{k} s ON s.type = n.type AND s.id = n.id AND s.dim = j)""")
    return ",\n".join(out)


def graph_ctes(base) -> str:
    return f"{edges_cte(base)}, {nodes_cte(types_of(base))}"


def batch_cte(size: int, seed: int = 0, epoch: int = 0, table: str = "orders", key: str = "o_orderkey") -> str:
    rank = f"row_number() OVER (ORDER BY {hash_int(str(seed), str(epoch), key)} * 1000003 + {key} % 1000003)"
    return f"batch AS (SELECT CAST(floor(({rank} - 1) / {size}) AS BIGINT) AS batch_id, {key} AS id FROM {table})"


def sample_ctes(fanouts, target: str = "order", seed: int = 0, epoch: int = 0) -> str:
    """``hop1``..: at most the fanout for each relation and destination, in md5 order."""
    out = [f"front1 AS (SELECT batch_id, '{target}' AS type, id FROM batch)"]
    for i, f in enumerate(fanouts, 1):
        ranked = f"SELECT *, row_number() OVER (PARTITION BY relation, dst ORDER BY md5(concat_ws('|', {seed}, {epoch}, {i}, relation, dst, src)), src) AS rk FROM edges"
        out.append(f"hop{i} AS (SELECT f.batch_id, e.relation, e.src_type, e.dst_type, e.src, e.dst FROM front{i} f JOIN ({ranked}) e ON e.dst_type = f.type AND e.dst = f.id WHERE e.rk <= {f})")
        out.append(f"front{i + 1} AS (SELECT DISTINCT batch_id, src_type AS type, src AS id FROM hop{i})")
    return ", ".join(out)


def random_part(p: int, seed: int = 0) -> str:
    """``part(type, id, part)`` from ``nodes``."""
    return f"part AS (SELECT type, id, CAST({hash_int(str(seed), 'type', 'id')} % {p} AS INT) AS part FROM nodes)"


TAGGED = "tagged AS (SELECT e.*, a.part AS src_part, b.part AS dst_part FROM edges e JOIN part a ON a.type = e.src_type AND a.id = e.src JOIN part b ON b.type = e.dst_type AND b.id = e.dst)"


def metatree_ctes(target: str, k: int) -> str:
    """``links`` with counts and ``tree`` from ``edges``; recursive."""
    return f"""links AS (SELECT relation, src_type, dst_type, count(*) AS n_edges FROM edges GROUP BY ALL),
tree(tree_id, path, depth, relation, src_type) AS (SELECT relation, relation, 1, relation, src_type FROM links WHERE dst_type = '{target}'
 UNION ALL SELECT t.tree_id, t.path || '/' || l.relation, t.depth + 1, l.relation, l.src_type FROM tree t JOIN links l ON l.dst_type = t.src_type WHERE t.depth < {k}),
counts AS (SELECT type, count(*) AS n_nodes FROM nodes GROUP BY type)"""


WEIGHTS_CTE = """weights AS (SELECT l.tree_id, CAST(l.w + v.w AS BIGINT) AS weight FROM
 (SELECT tree_id, sum(n_edges) AS w FROM (SELECT DISTINCT tree_id, relation FROM tree) JOIN links USING (relation) GROUP BY tree_id) l
 JOIN (SELECT tree_id, sum(n_nodes) AS w FROM (SELECT tree_id, src_type AS type FROM tree UNION SELECT tree_id, '{target}' FROM tree) JOIN counts USING (type) GROUP BY tree_id) v USING (tree_id))"""


def lpt_cte(p: int = 2) -> str:
    """Greedy assignment of ``weights`` to ``p`` parts as a recursion over the sorted list."""
    zeros = ", ".join(["CAST(0 AS BIGINT)"] * p)
    return f"""sorted AS (SELECT tree_id, weight, row_number() OVER (ORDER BY weight DESC, tree_id) AS rn FROM weights),
greedy(rn, tree_id, part_id, loads) AS (SELECT CAST(0 AS BIGINT), '', -1, [{zeros}]
 UNION ALL SELECT s.rn, s.tree_id, CAST(list_position(g.loads, list_min(g.loads)) - 1 AS INT), list_transform(g.loads, lambda x, i: CASE WHEN i = list_position(g.loads, list_min(g.loads)) THEN CAST(x + s.weight AS BIGINT) ELSE x END)
 FROM greedy g JOIN sorted s ON s.rn = g.rn + 1),
assigned AS (SELECT tree_id, part_id FROM greedy WHERE rn > 0)"""


def sampled_rgcn_cte(base, fanouts: int, hidden: int, start: str = "h0") -> str:
    """``e0``: embeddings (batch_id, id, dim, val) of the targets over the blocks ``hop1``..; ``h0`` holds the inputs."""
    k = fanouts
    out = [f"x{k} AS (SELECT f.batch_id, f.type, f.id, h.dim, h.val FROM front{k + 1} f JOIN {start} h ON h.type = f.type AND h.id = f.id)"]
    for d in range(k - 1, -1, -1):
        layer = k - d
        out.append(f"""a{d} AS (SELECT e.batch_id, e.relation, e.dst_type AS type, e.dst AS id, x.dim, avg(x.val) AS val FROM hop{d + 1} e JOIN x{d + 1} x ON x.batch_id = e.batch_id AND x.type = e.src_type AND x.id = e.src GROUP BY ALL),
s{d} AS (SELECT a.batch_id, a.type, a.id, CAST(j AS INT) AS dim, sum(a.val * {weight_sql('r.idx', layer, 'a.dim', 'j')}) AS val FROM a{d} a JOIN relations r USING (relation), range({hidden}) AS t(j) GROUP BY ALL),
x{d} AS (SELECT f.batch_id, f.type, f.id, CAST(j AS INT) AS dim, greatest(coalesce(s.val, 0), 0) AS val FROM front{d + 1} f CROSS JOIN range({hidden}) AS t(j) LEFT JOIN s{d} s ON s.batch_id = f.batch_id AND s.type = f.type AND s.id = f.id AND s.dim = j)""")
    return ", ".join(out)
