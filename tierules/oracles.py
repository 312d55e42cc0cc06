"""DuckDB SQL that says the same as the Spark queries, in another shape: a full cube, then joins over its cells."""

from __future__ import annotations

NETWORK_SQL = {
    "trade": """
places AS (SELECT n_nationkey, n_name AS "NATION", r_name AS "REGION" FROM nation JOIN region ON n_regionkey = r_regionkey),
nodes AS (
  SELECT c_custkey * 2 AS node_id, "REGION", "NATION", CAST(CAST(greatest(0, least(4, floor((c_acctbal + 1000) / 2200))) AS INT) AS VARCHAR) AS "BALANCE", c_mktsegment AS "SEGMENT"
  FROM customer JOIN places ON c_nationkey = n_nationkey
  UNION ALL
  SELECT s_suppkey * 2 + 1, "REGION", "NATION", CAST(CAST(greatest(0, least(4, floor((s_acctbal + 1000) / 2200))) AS INT) AS VARCHAR), NULL
  FROM supplier JOIN places ON s_nationkey = n_nationkey),
edges AS (SELECT o_custkey * 2 AS src, l_suppkey * 2 + 1 AS dst, l_returnflag AS "FLAG", l_linestatus AS "STATUS", o_orderpriority AS "PRIORITY" FROM lineitem JOIN orders ON l_orderkey = o_orderkey)""",
    "follow": """
places AS (SELECT n_nationkey, n_name AS "NATION", r_name AS "REGION" FROM nation JOIN region ON n_regionkey = r_regionkey),
habit AS (SELECT o_custkey, o_orderpriority, count(*) AS n FROM orders GROUP BY ALL),
habits AS (SELECT o_custkey, sum(n) AS n_orders, arg_min(o_orderpriority, (-n, o_orderpriority)) AS "PREFPRIO" FROM habit GROUP BY o_custkey),
nodes AS (
  SELECT c_custkey AS node_id, "REGION", "NATION", c_mktsegment AS "SEGMENT", CAST(CAST(greatest(0, least(4, floor((c_acctbal + 1000) / 2200))) AS INT) AS VARCHAR) AS "BALANCE",
    CASE WHEN n_orders IS NULL THEN '0' WHEN n_orders <= 7 THEN '1-7' WHEN n_orders <= 9 THEN '8-9' WHEN n_orders <= 11 THEN '10-11' ELSE '12+' END AS "ACTIVITY", "PREFPRIO"
  FROM customer JOIN places ON c_nationkey = n_nationkey LEFT JOIN habits ON c_custkey = o_custkey),
edges AS (
  SELECT * FROM (
    SELECT o_custkey AS src, lead(o_custkey) OVER (PARTITION BY l_partkey ORDER BY o_orderdate, o_orderkey, l_linenumber, l_shipdate, l_quantity, l_extendedprice, l_returnflag) AS dst, l_returnflag AS "FLAG"
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey) WHERE dst IS NOT NULL AND src <> dst)""",
    "copurchase": """
nodes AS (SELECT p_partkey AS node_id, p_type AS "TYPE", CAST((p_size - 1) // 10 AS VARCHAR) AS "SIZEBAND", p_brand AS "BRAND", split_part(p_name, ' ', 1) AS "NAMEWORD" FROM part),
lines AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem),
edges AS (
  SELECT src, dst, CASE WHEN f >= 5 THEN 'often' WHEN f >= 2 THEN 'moderate' ELSE 'occasional' END AS "STRENGTH"
  FROM (SELECT a.l_partkey AS src, b.l_partkey AS dst, count(*) AS f FROM lines a JOIN lines b USING (l_orderkey) WHERE a.l_partkey <> b.l_partkey GROUP BY ALL))""",
    "session": """
nodes AS (
  SELECT event_id AS node_id, event_type AS "ETYPE", CASE WHEN value < 11 THEN '0' WHEN value < 26 THEN '1' WHEN value < 46 THEN '2' WHEN value < 80 THEN '3' WHEN value IS NOT NULL THEN '4' END AS "VALBAND",
    CAST(hour(ts) // 6 AS VARCHAR) AS "HOUR" FROM events),
steps AS (SELECT event_id AS src, lead(event_id) OVER w AS dst, (epoch_us(lead(ts) OVER w) - epoch_us(ts)) / 3600000000 AS gap FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
edges AS (SELECT src, dst, CASE WHEN gap < 3 THEN '0' WHEN gap < 8 THEN '1' WHEN gap < 24 THEN '2' ELSE '3' END AS "GAP" FROM steps WHERE dst IS NOT NULL)""",
    "reply": """
nodes AS (SELECT conv_id * 1000 + turn AS node_id, role AS "ROLE", CASE WHEN length(text) < 160 THEN '0' WHEN length(text) < 300 THEN '1' WHEN length(text) < 800 THEN '2' WHEN text IS NOT NULL THEN '3' END AS "LENBAND" FROM conversations),
steps AS (SELECT conv_id * 1000 + turn AS src, lead(conv_id * 1000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst, turn FROM conversations),
edges AS (SELECT src, dst, CASE WHEN turn < 2 THEN 'early' ELSE 'later' END AS "TURNBAND" FROM steps WHERE dst IS NOT NULL)""",
    "neardup": """
nodes AS (SELECT d.doc_id AS node_id, lang AS "LANG", source AS "SOURCE", CAST(quality AS VARCHAR) AS "QUALITY" FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id),
keyed AS (SELECT doc_id, length(text) AS size, regexp_replace(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^a-z]', '', 'g') AS letters FROM documents),
firsts AS (SELECT letters, min(doc_id) AS first_id, arg_min(size, doc_id) AS first_size FROM keyed WHERE letters <> '' GROUP BY letters),
star AS (SELECT first_id AS src, doc_id AS dst, CASE WHEN size = first_size THEN 'same' ELSE 'other' END AS "SAMELEN" FROM keyed JOIN firsts USING (letters) WHERE doc_id <> first_id),
edges AS (SELECT * FROM star UNION ALL SELECT dst, src, "SAMELEN" FROM star)""",
    "nearest": """
vectors AS (SELECT vec_id, CAST(label AS VARCHAR) AS "LABEL", CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
norms AS (SELECT *, round(sqrt(list_sum(list_transform(v, lambda x: x * x))), 6) AS norm FROM vectors),
nodes AS (SELECT vec_id AS node_id, "LABEL", CASE WHEN norm < 0.5 THEN '0' WHEN norm < 1.5 THEN '1' WHEN norm < 5 THEN '2' ELSE '3' END AS "NORMBAND" FROM norms),
pairs AS (SELECT a.vec_id AS src, b.vec_id AS dst, round(list_cosine_similarity(a.v, b.v), 9) AS sim FROM vectors a JOIN vectors b ON a.vec_id <> b.vec_id WHERE a.vec_id % 100 = 0),
edges AS (SELECT src, dst, CASE WHEN sim < 0.3 THEN '0' WHEN sim < 0.6 THEN '1' WHEN sim < 0.9 THEN '2' ELSE '3' END AS "SIMBAND" FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY sim DESC, dst) AS nth FROM pairs) WHERE nth <= 5)""",
}
NETWORK_SQL["follow_seeded"] = NETWORK_SQL["follow"].replace("edges AS (", "all_edges AS (") + """,
edges AS (SELECT e.* FROM all_edges e JOIN nodes a ON e.src = a.node_id JOIN nodes b ON e.dst = b.node_id WHERE a."SEGMENT" = b."SEGMENT" OR (e.src + e.dst) % 3 = 0)"""


def _wide(net: str, node_attrs, edge_attrs) -> str:
    left = ", ".join(f'CAST(a."{x}" AS VARCHAR) AS "l_{x}"' for x in node_attrs)
    edge = "".join(f', CAST(e."{x}" AS VARCHAR) AS "w_{x}"' for x in edge_attrs)
    right = ", ".join(f'CAST(b."{x}" AS VARCHAR) AS "r_{x}"' for x in node_attrs)
    return f"WITH {NETWORK_SQL[net].strip()},\nwide AS (SELECT {left}{edge}, {right} FROM edges e JOIN nodes a ON e.src = a.node_id JOIN nodes b ON e.dst = b.node_id)"


def _columns(node_attrs, edge_attrs) -> list[str]:
    return [f"l_{x}" for x in node_attrs] + [f"w_{x}" for x in edge_attrs] + [f"r_{x}" for x in node_attrs]


def _side_text(prefix: str, attrs, value_prefix: str | None = None, present=None) -> str:
    parts = ", ".join(f"CASE WHEN {present(x) if present else f'g.{prefix}_{x}_in'} THEN '{x}:' || g.\"{value_prefix or prefix}_{x}\" END" for x in sorted(attrs))
    return f"concat_ws(', ', {parts})" if parts else "''"


def rules_cte(net: str, node_attrs, edge_attrs, homophily) -> str:
    """CTEs up to `scored`: every non-null rule with supp, supp_lw, supp_r, heff, beta size, trivial flag."""
    cols = _columns(node_attrs, edge_attrs)
    grouped = ", ".join(f'"{c}"' for c in cols)
    flags = ", ".join(f'GROUPING("{c}") = 0 AS {c}_in' for c in cols)
    valid = " AND ".join(f'(NOT {c}_in OR "{c}" IS NOT NULL)' for c in cols)
    h = [x for x in node_attrs if x in homophily]
    conflict = {x: f'(g.l_{x}_in AND g.r_{x}_in AND g."l_{x}" <> g."r_{x}")' for x in h}
    beta = " + ".join(f"CAST({c} AS INT)" for c in conflict.values()) or "0"
    trivial = " AND ".join((f'(NOT g.r_{x}_in OR (g.l_{x}_in AND g."l_{x}" = g."r_{x}"))' if x in h else f"NOT g.r_{x}_in") for x in node_attrs)
    htext = _side_text("h", h, "l", lambda x: conflict[x])
    return f"""{_wide(net, node_attrs, edge_attrs)},
cube AS MATERIALIZED (SELECT {grouped}, {flags}, count(*) AS c FROM wide GROUP BY CUBE ({grouped})),
cells AS MATERIALIZED (SELECT g.*, {_side_text('l', node_attrs)} AS ltext, {_side_text('w', edge_attrs)} AS wtext, {_side_text('r', node_attrs)} AS rtext, {htext} AS htext, {beta} AS n_beta, {trivial} AS trivial
  FROM cube g WHERE {valid}),
total AS (SELECT count(*) AS n FROM wide),
scored AS MATERIALIZED (
  SELECT x.*, x.c AS supp, lw.c AS supp_lw, r.c AS supp_r, CASE WHEN x.n_beta = 0 THEN 0 ELSE coalesce(hh.c, 0) END AS heff,
    '(' || x.ltext || ')' || CASE WHEN x.wtext = '' THEN ' -> ' ELSE ' -[' || x.wtext || ']-> ' END || '(' || x.rtext || ')' AS rule
  FROM cells x
  JOIN cells lw ON lw.ltext = x.ltext AND lw.wtext = x.wtext AND lw.rtext = ''
  JOIN cells r ON r.ltext = '' AND r.wtext = '' AND r.rtext = x.rtext
  LEFT JOIN cells hh ON hh.ltext = x.ltext AND hh.wtext = x.wtext AND hh.rtext = x.htext AND x.n_beta > 0
  WHERE x.rtext <> '')"""


SCORES = {
    "nhp": "CASE WHEN supp_lw <> heff THEN CAST(supp AS DOUBLE) / CAST(supp_lw - heff AS DOUBLE) END",
    "conf": "CAST(supp AS DOUBLE) / CAST(supp_lw AS DOUBLE)",
    "laplace": "CAST(supp + 1 AS DOUBLE) / CAST(supp_lw + 2 AS DOUBLE)",
    "gain": "CAST(supp AS DOUBLE) - CAST(0.5 AS DOUBLE) * CAST(supp_lw AS DOUBLE)",
    "leverage": "CAST(supp AS DOUBLE) - CAST(supp_lw AS DOUBLE) * CAST(supp_r AS DOUBLE) / CAST((SELECT n FROM total) AS DOUBLE)",
    "conviction": "CASE WHEN supp_lw <> supp THEN (CAST((SELECT n FROM total) AS DOUBLE) - CAST(supp_r AS DOUBLE)) * CAST(supp_lw AS DOUBLE) / (CAST((SELECT n FROM total) AS DOUBLE) * CAST(supp_lw - supp AS DOUBLE)) END",
    "lift": "CAST((SELECT n FROM total) AS DOUBLE) * CAST(supp AS DOUBLE) / (CAST(supp_lw AS DOUBLE) * CAST(supp_r AS DOUBLE))",
}


def topk(net: str, node_attrs, edge_attrs, homophily, min_supp: int, threshold: float, k: int | None, metric: str = "nhp", allow_empty_lhs: bool = True, generality: bool = True, keep_trivial: bool = False, supp_r: bool = False, where: str = "true") -> str:
    """Definition of the top-k query over the cube."""
    same = " AND ".join(f'(NOT o.{c}_in OR (g.{c}_in AND o."{c}" = g."{c}"))' for c in _columns(node_attrs, edge_attrs) if c[0] in "lw")
    general = f"WHERE NOT EXISTS (SELECT 1 FROM good o WHERE o.rtext = g.rtext AND (o.ltext <> g.ltext OR o.wtext <> g.wtext) AND {same})" if generality else ""
    extra = ", supp_r" if supp_r else ""
    columns = f"rule, CAST(supp AS BIGINT) AS supp, CAST(supp_lw AS BIGINT) AS supp_lw, CAST(heff AS BIGINT) AS heff, {SCORES['conf']} AS conf, {SCORES['nhp']} AS nhp, trivial, score{extra}"
    order = "row_number() OVER (ORDER BY score DESC, supp DESC, rule)"
    top = f"SELECT CAST({order} AS INT) AS rank, {columns} FROM kept ORDER BY rank LIMIT {k}" if k is not None else f"SELECT {columns} FROM kept"
    return f"""{rules_cte(net, node_attrs, edge_attrs, homophily)},
good AS (SELECT * FROM (SELECT *, {SCORES[metric]} AS score FROM scored) WHERE supp >= {min_supp} AND score >= {threshold} AND {where}{'' if keep_trivial else ' AND NOT trivial'}{'' if allow_empty_lhs else " AND ltext <> ''"}),
kept AS (SELECT g.* FROM good g {general})
{top}"""


def edge_counts(net: str, node_attrs, edge_attrs) -> str:
    cols = _columns(node_attrs, edge_attrs)
    listed = ", ".join(f'"{c}"' for c in cols)
    return f"{_wide(net, node_attrs, edge_attrs)}\nSELECT {listed}, count(*) AS cnt FROM wide GROUP BY ALL"


def only(node_attrs, lhs, rhs, edge_attrs=(), edge=()) -> str:
    """The condition on `scored` that rules have just these attributes."""
    return " AND ".join(("" if a in chosen else "NOT ") + f"{p}_{a}_in" for p, attrs, chosen in (("l", node_attrs, lhs), ("w", edge_attrs, edge), ("r", node_attrs, rhs)) for a in attrs)


def value_text(prefix: str, attrs) -> str:
    """attribute:value of the columns of `wide` that are not null, as rule texts have them."""
    parts = ", ".join(f"""CASE WHEN "{prefix}_{a}" IS NOT NULL THEN '{a}:' || "{prefix}_{a}" END""" for a in sorted(attrs))
    return f"concat_ws(', ', {parts})" if parts else "''"
