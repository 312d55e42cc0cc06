"""Registered queries over the given tables, and DuckDB SQL that says the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierules import baselines, explore, inventory, layout, oracles, prepare, workloads
from tierules.cuboid import Cuboid, base
from tierules.encode import dictionary
from tierules.operators import relational as ops
from tierules.plans.mine import left_patterns, mine, sides
from tierules.sources.networks import NETWORKS
from tierules.streaming import edges as streams

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def cube_of(spark: SparkSession, sf_dir: str, net: str, node_attrs, edge_attrs, homophily) -> Cuboid:
    """The base cuboid of a network, counted from the given tables at each call: they may have changed since the last."""
    return base(NETWORKS[net](spark, sf_dir).select(node_attrs, edge_attrs, homophily))


def add(name: str, query: Query, sql: str | None = None) -> None:
    _QUERIES[name] = query
    if sql:
        _SQL[name] = sql


# network, node attributes, edge attributes, homophily, minimum support, threshold, k, options
TRADE = ("trade", ("REGION", "BALANCE"), ("FLAG",), ("REGION",))
ALL_H = ("follow_seeded", ("SEGMENT", "REGION", "BALANCE"), (), ("SEGMENT", "REGION", "BALANCE"))
SEEDED = ("follow_seeded", ("SEGMENT", "REGION", "BALANCE"), ("FLAG",), ("SEGMENT", "REGION"))
PARTS = ("copurchase", ("TYPE", "SIZEBAND"), ("STRENGTH",), ("TYPE", "SIZEBAND"))
PARTS_H1 = ("copurchase", ("TYPE", "SIZEBAND"), ("STRENGTH",), ("TYPE",))
REPLY = ("reply", ("ROLE", "LENBAND"), ("TURNBAND",), ("LENBAND",))
SESSION = ("session", ("ETYPE", "VALBAND"), ("GAP",), ("ETYPE",))

TOPK = {
    "topk_nhp_trade": (TRADE, 50, 0.30, 50, {}),
    "topk_nhp_all_homophily": (ALL_H, 27, 0.25, 50, {}),
    "topk_nhp_follow_seeded": (SEEDED, 50, 0.30, 50, {}),
    "topk_nhp_copurchase": (PARTS, 50, 0.25, 20, {}),
    "topk_nonempty_lhs": (PARTS_H1, 231, 0.15, 20, {"allow_empty_lhs": False}),
    "topk_nhp_session": (SESSION, 50, 0.22, 30, {}),
    "topk_nhp_reply": (REPLY, 5, 0.30, 30, {}),
    "topk_unlimited": (TRADE, 50, 0.30, None, {}),
    "topk_by_conf": (ALL_H, 27, 0.25, 50, {"metric": "conf", "keep_trivial": True, "generality": False}),
    "topk_metric_laplace": (PARTS, 50, 0.2, 30, {"metric": "laplace"}),
    "topk_metric_gain": (PARTS, 50, -2000.0, 30, {"metric": "gain"}),
    "topk_metric_leverage": (PARTS, 50, 5.0, 30, {"metric": "leverage"}),
    "topk_metric_conviction": (PARTS, 50, 1.01, 30, {"metric": "conviction"}),
    "topk_metric_lift": (PARTS, 50, 1.05, 30, {"metric": "lift"}),
    "rules_all_unfiltered": (TRADE, 1, 0.0, None, {"keep_trivial": True, "generality": False, "prune": False, "dynamic": False}),
    "rules_two_homophily": (ALL_H, 20, 0.0, None, {"keep_trivial": True, "generality": False, "prune": False, "dynamic": False}),
    "ablation_no_generality": (TRADE, 50, 0.30, 50, {"generality": False}),
    "no_homophily_is_conf": (("trade", ("REGION", "BALANCE"), ("FLAG",), ()), 50, 0.22, 50, {"allow_empty_lhs": False}),
}


#: mined by waves however small the cuboid is, so that both ways are compared with SQL
BY_WAVES = ("topk_nhp_all_homophily", "topk_nhp_follow_seeded", "topk_nonempty_lhs", "topk_unlimited", "topk_by_conf", "rules_two_homophily", "ablation_no_generality")
for _name in BY_WAVES:
    TOPK[_name][4]["local_rows"] = 0


def _topk(net, supp, threshold, k, options) -> Query:
    return lambda spark, sf: mine(cube_of(spark, sf, *net), supp, threshold, k, **options)


for _name, (_net, _supp, _thr, _k, _opts) in TOPK.items():
    _metric = _opts.get("metric", "nhp")
    _sql_opts = {o: v for o, v in _opts.items() if o in ("allow_empty_lhs", "generality", "keep_trivial")}
    add(_name, _topk(_net, _supp, _thr, _k, _opts), oracles.topk(*_net, _supp, _thr, _k, _metric, supp_r=_metric in ("leverage", "conviction", "lift"), **_sql_opts))

_PARTS_SQL = oracles.topk(*PARTS, 50, 0.25, 20)
for _name, _f in {
    "topk_fixed": lambda c: mine(c, 50, 0.25, 20, dynamic=False, local_rows=0),
    "topk_rising": lambda c: mine(c, 50, 0.25, 20, lift_keys=0, local_rows=0),
    "definition_miner": lambda c: baselines.by_definition(c, 50, 0.25, 20),
    "baseline_wide_iceberg": lambda c: baselines.wide_iceberg(c, 50, 0.25, 20),
    "baseline_split_iceberg": lambda c: baselines.split_iceberg(c, 50, 0.25, 20),
    "baseline_frequent_sets": lambda c: baselines.frequent_sets(c, 50, 0.25, 20),
    "subtree_miner": lambda c: baselines.subtree(c, 50, 0.25, 20),
}.items():
    add(_name, lambda spark, sf, f=_f: f(cube_of(spark, sf, *PARTS)), _PARTS_SQL)


def _edge_counts(net, node_attrs, edge_attrs) -> Query:
    def run(spark, sf):
        wide = layout.wide(NETWORKS[net](spark, sf).select(node_attrs, edge_attrs))
        return wide.groupBy(*wide.columns).agg(F.count("*").alias("cnt"))

    return run


COUNTED = (
    ("trade", ("REGION", "SEGMENT"), ("FLAG", "STATUS", "PRIORITY")),
    ("follow", ("SEGMENT", "ACTIVITY", "PREFPRIO"), ("FLAG",)),
    ("follow_seeded", ("SEGMENT", "REGION"), ("FLAG",)),
    ("copurchase", ("TYPE", "BRAND"), ("STRENGTH",)),
    ("session", ("ETYPE", "VALBAND", "HOUR"), ("GAP",)),
    ("reply", ("ROLE", "LENBAND"), ("TURNBAND",)),
    ("neardup", ("LANG", "SOURCE", "QUALITY"), ("SAMELEN",)),
)
for _net, _n, _e in COUNTED:
    add(f"net_{_net}_edges", _edge_counts(_net, _n, _e), oracles.edge_counts(_net, _n, _e))


def _left_supports(spark, sf) -> DataFrame:
    cube = cube_of(spark, sf, *SEEDED)
    lw = left_patterns(cube, 50, sides(cube))
    return lw.select(cube.codes.node.text(F.col("lmask"), F.col("lkey")).alias("lhs"), cube.codes.edge.text(F.col("wmask"), F.col("wkey")).alias("edge"), "supp_lw")


add("support_lw", _left_supports, oracles.rules_cte(*SEEDED) + "\nSELECT ltext AS lhs, wtext AS edge, c AS supp_lw FROM cells WHERE rtext = '' AND c >= 50")


def _histogram(spark, sf) -> DataFrame:
    cube = cube_of(spark, sf, *ALL_H)
    lw = left_patterns(cube, 1, sides(cube, lhs_attrs=("SEGMENT", "REGION")))
    out = lw.where(F.col("lmask") == 3).select(cube.codes.node.text(F.col("lmask"), F.col("lkey")).alias("lhs"), F.explode("hist").alias("match", "n"))
    return out.select("lhs", F.col("match").cast("int").alias("match"), "n")


add("match_histogram", _histogram, oracles._wide("follow_seeded", *ALL_H[1:3]) + """
SELECT 'REGION:' || "l_REGION" || ', SEGMENT:' || "l_SEGMENT" AS lhs, CAST(CASE WHEN "l_SEGMENT" = "r_SEGMENT" THEN 1 ELSE 0 END + CASE WHEN "l_REGION" = "r_REGION" THEN 2 ELSE 0 END AS INT) AS match, count(*) AS n
FROM wide GROUP BY ALL""")

_SEED = "(SEGMENT:AUTOMOBILE) -> (SEGMENT:BUILDING)"


def _probe(spark, sf) -> DataFrame:
    cube = cube_of(spark, sf, *ALL_H)
    return explore.probe(cube, explore.variations(cube, _SEED, ("swap_left", "swap_right", "swap_sides", "add_right"))).select("rule", "supp", "supp_lw", "supp_r", "heff", "conf", "nhp", "trivial")


_PROBED = f"""{oracles.rules_cte(*ALL_H)}
SELECT rule, CAST(supp AS BIGINT) AS supp, CAST(supp_lw AS BIGINT) AS supp_lw, CAST(supp_r AS BIGINT) AS supp_r, CAST(heff AS BIGINT) AS heff, {oracles.SCORES['conf']} AS conf, {oracles.SCORES['nhp']} AS nhp, trivial
FROM scored WHERE wtext = '' AND (rule = '(SEGMENT:BUILDING) -> (SEGMENT:AUTOMOBILE)' OR
  (rtext = 'SEGMENT:BUILDING' AND ltext LIKE 'SEGMENT:%' AND ltext NOT LIKE '%,%' AND ltext <> 'SEGMENT:AUTOMOBILE')
  OR (ltext = 'SEGMENT:AUTOMOBILE' AND rtext LIKE 'SEGMENT:%' AND rtext NOT LIKE '%,%' AND rtext <> 'SEGMENT:BUILDING')
  OR (ltext = 'SEGMENT:AUTOMOBILE' AND (rtext LIKE 'REGION:%, SEGMENT:BUILDING' OR rtext LIKE 'BALANCE:%, SEGMENT:BUILDING') AND length(rtext) - length(replace(rtext, ',', '')) = 1))"""
add("variations_of_seed", _probe, _PROBED)
add(
    "distribution_nodes", lambda spark, sf: explore.distribution(NETWORKS["copurchase"](spark, sf), "TYPE"),
    f"WITH {oracles.NETWORK_SQL['copurchase'].strip()} SELECT \"TYPE\" AS value, count(*) AS n, count(*) / CAST((SELECT count(*) FROM nodes) AS DOUBLE) AS share FROM nodes GROUP BY 1",
)
add(
    "distribution_targets", lambda spark, sf: explore.distribution(NETWORKS["follow_seeded"](spark, sf), "SEGMENT", "edges_dst"),
    f"WITH {oracles.NETWORK_SQL['follow_seeded'].strip()} SELECT \"SEGMENT\" AS value, count(*) AS n, count(*) / CAST((SELECT count(*) FROM edges) AS DOUBLE) AS share FROM edges JOIN nodes ON dst = node_id GROUP BY 1",
)


def _skew(spark, sf) -> DataFrame:
    return explore.skew_check(cube_of(spark, sf, *PARTS), ["(TYPE:LARGE) -> (TYPE:MEDIUM)", "(SIZEBAND:0) -> (SIZEBAND:4)", "(TYPE:ECONOMY, SIZEBAND:0) -[STRENGTH:moderate]-> (SIZEBAND:4)"])


add("skew_check", _skew, f"""{oracles.rules_cte(*PARTS)}
SELECT rule, {oracles.SCORES['nhp']} AS nhp, CAST(supp_r AS DOUBLE) / CAST((SELECT n FROM total) AS DOUBLE) AS base_share, {oracles.SCORES['lift']} AS lift FROM scored
WHERE rule IN ('(TYPE:LARGE) -> (TYPE:MEDIUM)', '(SIZEBAND:0) -> (SIZEBAND:4)', '(SIZEBAND:0, TYPE:ECONOMY) -[STRENGTH:moderate]-> (SIZEBAND:4)')""")
add("homophily_index", lambda spark, sf: explore.homophily_index(cube_of(spark, sf, *ALL_H)), oracles._wide("follow_seeded", *ALL_H[1:3]) + " " + " UNION ALL ".join(
    f"""SELECT '{a}' AS attr, same_share, chance_share, same_share / chance_share AS ratio FROM (
  SELECT (SELECT CAST(sum(CASE WHEN "l_{a}" = "r_{a}" THEN 1 ELSE 0 END) AS DOUBLE) / count(*) FROM wide) AS same_share,
    (SELECT CAST(sum(x.n * y.n) AS DOUBLE) / CAST((SELECT count(*) * count(*) FROM wide) AS DOUBLE) FROM (SELECT "l_{a}" AS v, count(*) AS n FROM wide GROUP BY 1) x JOIN (SELECT "r_{a}" AS v, count(*) AS n FROM wide GROUP BY 1) y USING (v)) AS chance_share)"""
    for a in ALL_H[1]
))
add("coverage", lambda spark, sf: explore.coverage(cube_of(spark, sf, *ALL_H), ["(SEGMENT:AUTOMOBILE) -> (SEGMENT:BUILDING)", "() -> (BALANCE:3)"]), oracles._wide("follow_seeded", *ALL_H[1:3]) + """
SELECT count(*) FILTER (WHERE ("l_SEGMENT" = 'AUTOMOBILE' AND "r_SEGMENT" = 'BUILDING') OR "r_BALANCE" = '3') AS covered, count(*) AS edges, CAST(count(*) FILTER (WHERE ("l_SEGMENT" = 'AUTOMOBILE' AND "r_SEGMENT" = 'BUILDING') OR "r_BALANCE" = '3') AS DOUBLE) / count(*) AS share FROM wide""")
add("mixing_matrix", lambda spark, sf: explore.mixing_matrix(NETWORKS["session"](spark, sf), "HOUR", ["0", "1", "2", "3"]), f"""WITH {oracles.NETWORK_SQL['session'].strip()}
SELECT a."HOUR" AS source_value, count(*) FILTER (WHERE b."HOUR" = '0') AS "0", count(*) FILTER (WHERE b."HOUR" = '1') AS "1", count(*) FILTER (WHERE b."HOUR" = '2') AS "2", count(*) FILTER (WHERE b."HOUR" = '3') AS "3" FROM edges JOIN nodes a ON src = a.node_id JOIN nodes b ON dst = b.node_id GROUP BY 1""")
add("layout_cells", lambda spark, sf: layout.cells(NETWORKS["follow"](spark, sf).select(("REGION", "NATION", "SEGMENT", "BALANCE"), ("FLAG",))), f"""WITH {oracles.NETWORK_SQL['follow'].strip()},
c AS (SELECT count(*) AS e, count(DISTINCT src) AS vs, count(DISTINCT dst) AS vt, (SELECT count(*) FROM nodes) AS v FROM edges)
SELECT e * 9 AS wide, v * 6 + e * 2 + v * 4 AS compact_bound, vs * 6 + e * 2 + vt * 4 AS compact_actual, (vs * 6 + e * 2 + vt * 4) / CAST(e * 9 AS DOUBLE) AS ratio FROM c""")


def _starts(spark, sf) -> DataFrame:
    return layout.split(NETWORKS["session"](spark, sf), 8).source_side.select("node_id", "out_degree", F.col("start").cast("long").alias("start"))


add("layout_source_side", _starts, f"""WITH {oracles.NETWORK_SQL['session'].strip()}, d AS (SELECT src AS node_id, count(*) AS out_degree FROM edges GROUP BY 1)
SELECT node_id, out_degree, CAST(coalesce(sum(out_degree) OVER (ORDER BY node_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS start FROM d""")
add("encode_dictionary", lambda spark, sf: dictionary(NETWORKS["trade"](spark, sf).select(("REGION", "SEGMENT"), ())), f"""WITH {oracles.NETWORK_SQL['trade'].strip()},
v AS (SELECT 'REGION' AS attr, "REGION" AS value, count(*) AS n FROM nodes GROUP BY 2 UNION ALL SELECT 'SEGMENT', "SEGMENT", count(*) FROM nodes GROUP BY 2)
SELECT 'node' AS side, attr, CASE WHEN value IS NULL THEN 0 ELSE CAST(row_number() OVER (PARTITION BY attr ORDER BY value NULLS LAST) AS INT) END AS code, value, n FROM v""")
add("prep_majority", lambda spark, sf: prepare.majority(spark.read.parquet(f"{sf}/orders.parquet"), "o_custkey", "o_orderpriority"), """
SELECT o_custkey, arg_min(o_orderpriority, (-n, o_orderpriority)) AS o_orderpriority FROM (SELECT o_custkey, o_orderpriority, count(*) AS n FROM orders GROUP BY ALL) GROUP BY 1""")
add("prep_text_category", lambda spark, sf: prepare.text_category(spark.read.parquet(f"{sf}/part.parquet"), "p_partkey", "p_name", 200), """
WITH w AS (SELECT DISTINCT p_partkey, unnest(string_split(lower(p_name), ' ')) AS word FROM part), u AS (SELECT word, count(*) AS n FROM w GROUP BY 1 HAVING count(*) > 200)
SELECT p.p_partkey, x.category FROM part p LEFT JOIN (SELECT p_partkey, arg_min(word, (-n, word)) AS category FROM w JOIN u USING (word) GROUP BY 1) x USING (p_partkey)""")
add("prep_age_bands", lambda spark, sf: spark.read.parquet(f"{sf}/part.parquet").groupBy(prepare.age_band(F.col("p_size")).alias("band")).agg(F.count("*").alias("n")), """
SELECT CASE WHEN p_size < 7 THEN '0-6' WHEN p_size < 14 THEN '7-13' WHEN p_size < 18 THEN '14-17' WHEN p_size < 25 THEN '18-24' WHEN p_size < 35 THEN '25-34' WHEN p_size < 45 THEN '35-44' WHEN p_size < 55 THEN '45-54' WHEN p_size < 65 THEN '55-64' WHEN p_size < 80 THEN '65-79' ELSE '80+' END AS band, count(*) AS n FROM part GROUP BY 1""")
add("prep_mirror", lambda spark, sf: prepare.mirror_undirected(NETWORKS["reply"](spark, sf).edges), f"WITH {oracles.NETWORK_SQL['reply'].strip()} SELECT src, dst, \"TURNBAND\" FROM edges UNION ALL SELECT dst, src, \"TURNBAND\" FROM edges")


def _stream(kind: str) -> Query:
    def run(spark, sf):
        import uuid

        from tierules.plans.store import shared_dir, ship_package

        ship_package(spark)
        source = streams.events(spark, f"{sf}/events.parquet")
        made = {
            "tumbling": lambda: streams.tumbling_counts(source, "1 day"), "sliding": lambda: streams.tumbling_counts(source, "1 day", "6 hours"), "session": lambda: streams.session_counts(source),
            "edges": lambda: streams.user_edges(source),
        }[kind]()
        return streams.collect_now(made, "append" if kind == "edges" else "complete", f"{shared_dir(spark)}/tierules-{kind}-{uuid.uuid4().hex}")

    return run


add("stream_tumbling", _stream("tumbling"), "SELECT time_bucket(INTERVAL 1 DAY, ts) AS window_start, event_type, count(*) AS n FROM events GROUP BY ALL")
add("stream_sliding", _stream("sliding"), "SELECT time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR AS window_start, event_type, count(*) AS n FROM events, range(4) r(k) GROUP BY ALL")
add("stream_sessions", _stream("session"), """
WITH s AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM s)
SELECT user_id, min(ts) AS session_start, max(ts) + INTERVAL 12 HOUR AS session_end, count(*) AS n FROM g GROUP BY user_id, g""")
add("stream_user_edges", _stream("edges"), """
SELECT * FROM (SELECT event_id AS src, lead(event_id) OVER w AS dst, event_type AS src_type, lead(event_type) OVER w AS dst_type, epoch_us(lead(ts) OVER w) - epoch_us(ts) AS gap_us FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE dst IS NOT NULL""")

for _name, (_f, _sql) in ops.QUERIES.items():
    add(_name, _f, _sql)
workloads.register(add, cube_of)
inventory.register(add, cube_of)


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


