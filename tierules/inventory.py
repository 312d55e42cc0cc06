"""Queries for the parts of the method that no mining query shows on its own, each with DuckDB SQL that says the same."""

from __future__ import annotations

import re
import uuid
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierules import baselines, explore, layout, prepare
from tierules.cuboid import partition_counts
from tierules.functions.surface import entropy_of, register_sql, submasks_of
from tierules.model import Network, NetworkSpec
from tierules.operators import relational as ops
from tierules.oracles import NETWORK_SQL, SCORES, _wide, edge_counts, only, rules_cte, topk, value_text
from tierules.plans.mine import left_patterns, mine, right_supports, sides
from tierules.plans.store import materialize, shared_dir, ship_package
from tierules.sources import files
from tierules.sources.networks import NETWORKS
from tierules.streaming import edges as streams

ALL_H = ("follow_seeded", ("SEGMENT", "REGION", "BALANCE"), (), ("SEGMENT", "REGION", "BALANCE"))
SEEDED = ("follow_seeded", ("SEGMENT", "REGION", "BALANCE"), ("FLAG",), ("SEGMENT", "REGION"))
TRADE = ("trade", ("REGION", "BALANCE"), ("FLAG",), ("REGION",))
PLACES = ("trade", ("REGION", "NATION"), ("FLAG",), ("REGION", "NATION"))
SEED = "(SEGMENT:AUTOMOBILE) -> (SEGMENT:BUILDING)"
OTHER = "(SEGMENT:BUILDING) -> (SEGMENT:AUTOMOBILE)"
AUDIENCE = "(SEGMENT:BUILDING, REGION:AFRICA) -[FLAG:R]-> (REGION:ASIA)"
#: what the lines of an order may be, by bit
LINE_KINDS = (("l_returnflag", "A"), ("l_returnflag", "N"), ("l_returnflag", "R"), ("l_linestatus", "F"), ("l_linestatus", "O"))
COUNTS = "CAST(supp AS BIGINT) AS supp, CAST(supp_lw AS BIGINT) AS supp_lw"


def _network(net: str) -> str:
    return f"WITH {NETWORK_SQL[net].strip()}"


def _table(spark, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def _folder(spark, kind: str) -> str:
    return f"{shared_dir(spark)}/tierules-{kind}-{uuid.uuid4().hex}"


def _scored(net, condition: str, columns: str) -> str:
    return f"{rules_cte(*net)}\nSELECT {columns} FROM scored WHERE {condition}"


def measures_and_supports(add, cube_of) -> None:
    def scores(net, lhs, rhs, *columns, where=None):
        def run(spark, sf):
            found = explore.scores(cube_of(spark, sf, *net), lhs, rhs)
            return (found if where is None else found.where(where)).select("rule", *columns)

        return run

    pair, both = ("SEGMENT",), ("SEGMENT", "REGION")
    of_pair, of_both = only(ALL_H[1], pair, pair), only(ALL_H[1], both, both)
    add("confidence_pairs", scores(ALL_H, pair, ("REGION",), "supp", "supp_lw", "conf"), _scored(ALL_H, only(ALL_H[1], pair, ("REGION",)), f"rule, {COUNTS}, {SCORES['conf']} AS conf"))
    add("heff_pairs", scores(ALL_H, pair, pair, "heff"), _scored(ALL_H, of_pair, "rule, CAST(heff AS BIGINT) AS heff"))
    add("nhp_pairs", scores(ALL_H, pair, pair, "supp", "nhp"), _scored(ALL_H, of_pair, f"rule, CAST(supp AS BIGINT) AS supp, {SCORES['nhp']} AS nhp"))
    for name, n in (("nhp_two_homophily", 2), ("nhp_partial_beta", 1)):
        add(name, scores(ALL_H, both, both, "heff", "nhp", where=f"bit_count(beta) = {n}"), _scored(ALL_H, f"{of_both} AND n_beta = {n}", f"rule, CAST(heff AS BIGINT) AS heff, {SCORES['nhp']} AS nhp"))
    add("trivial_rules", scores(ALL_H, both, both, "supp", "conf", where="trivial"), _scored(ALL_H, f"{of_both} AND trivial", f"rule, CAST(supp AS BIGINT) AS supp, {SCORES['conf']} AS conf"))
    add("most_general", lambda spark, sf: mine(cube_of(spark, sf, *SEEDED), 50, 0.27, None), topk(*SEEDED, 50, 0.27, None))
    for name in ("laplace", "gain", "leverage", "conviction", "lift"):
        add(
            f"metric_{name}", lambda spark, sf, m=name: explore.measures(cube_of(spark, sf, *TRADE), ("REGION",), ("BALANCE",)).select("rule", F.col(m).alias("value")),
            _scored(TRADE, only(TRADE[1], ("REGION",), ("BALANCE",), TRADE[2]), f"rule, {SCORES[name]} AS value"),
        )

    def singles(spark, sf):
        cube = cube_of(spark, sf, *SEEDED)
        node, edge = cube.codes.node, cube.codes.edge
        left = left_patterns(cube, 1, sides(cube)).where(F.bit_count("lmask") + F.bit_count("wmask") == 1)
        of_left = left.where("wmask = 0").select(F.lit("source").alias("side"), node.text(F.col("lmask"), F.col("lkey")).alias("descriptor"), F.col("supp_lw").alias("supp"))
        of_edge = left.where("lmask = 0").select(F.lit("edge").alias("side"), edge.text(F.col("wmask"), F.col("wkey")).alias("descriptor"), F.col("supp_lw").alias("supp"))
        right = right_supports(cube, [1 << i for i in range(len(SEEDED[1]))])
        return of_left.unionByName(of_edge).unionByName(right.select(F.lit("target").alias("side"), node.text(F.col("rmask"), F.col("rkey")).alias("descriptor"), F.col("supp_r").alias("supp")))

    single = " UNION ALL ".join(
        f"""SELECT '{side}' AS side, '{a}:' || "{p}_{a}" AS descriptor, count(*) AS supp FROM wide WHERE "{p}_{a}" IS NOT NULL GROUP BY 2"""
        for side, p, attrs in (("source", "l", SEEDED[1]), ("edge", "w", SEEDED[2]), ("target", "r", SEEDED[1])) for a in attrs
    )
    add("support_single", singles, f"{_wide(*SEEDED[:3])} {single}")

    def right(spark, sf):
        cube = cube_of(spark, sf, *ALL_H)
        return right_supports(cube, list(range(1, 8))).select(cube.codes.node.text(F.col("rmask"), F.col("rkey")).alias("rhs"), "supp_r")

    add("support_r", right, f"{rules_cte(*ALL_H)}\nSELECT rtext AS rhs, c AS supp_r FROM cells WHERE ltext = '' AND wtext = '' AND rtext <> ''")

    def cuboid(spark, sf):
        cube = cube_of(spark, sf, *TRADE)
        node, edge = cube.codes.node, cube.codes.edge
        return cube.rows.select(
            node.text(F.col("lnn"), F.col("lcode")).alias("lhs"), edge.text(F.col("wnn"), F.col("wcode")).alias("edge"), node.text(F.col("rnn"), F.col("rcode")).alias("rhs"), F.col("mm").alias("match"), "cnt"
        )

    add("base_cuboid", cuboid, f"""{_wide(*TRADE[:3])}
SELECT {value_text('l', TRADE[1])} AS lhs, {value_text('w', TRADE[2])} AS edge, {value_text('r', TRADE[1])} AS rhs, CAST(CASE WHEN "l_REGION" = "r_REGION" THEN 1 ELSE 0 END AS INT) AS match, count(*) AS cnt FROM wide GROUP BY ALL""")
    add("partition_counts", lambda spark, sf: partition_counts(NETWORKS["follow"](spark, sf).nodes, "PREFPRIO"), f'{_network("follow")} SELECT "PREFPRIO" AS value, count(*) AS n FROM nodes GROUP BY 1')


def results(add, cube_of) -> None:
    def trade(spark, sf, *args, **options):
        return mine(cube_of(spark, sf, *TRADE), *args, **options)

    add("side_restriction", lambda spark, sf: trade(spark, sf, 50, 0.2, 50, lhs_attrs=("BALANCE",), rhs_attrs=("REGION",), edge_attrs=()), topk(*TRADE, 50, 0.2, 50, where=only(("REGION",), (), ("REGION",)) + " AND NOT r_BALANCE_in AND NOT w_FLAG_in"))
    by_conf = topk(*TRADE, 50, 0.25, 200, "conf", keep_trivial=True, generality=False)
    ranked = f"""SELECT CAST(row_number() OVER (ORDER BY score DESC, supp DESC, rule) AS INT) AS rank, * EXCLUDE (rank) FROM ({by_conf}) WHERE NOT trivial ORDER BY rank LIMIT 20"""
    add("baseline_conf_then_filter", lambda spark, sf: baselines.conf_then_filter(cube_of(spark, sf, *TRADE), 50, 0.25, 20, 200), ranked)

    def missed(spark, sf):
        cube = cube_of(spark, sf, *TRADE)
        return baselines.missed(baselines.conf_then_filter(cube, 50, 0.25, 20, 200), mine(cube, 50, 0.25, 20)).select("rule", "nhp", "conf")

    add("missed_rules", missed, f"SELECT rule, nhp, conf FROM ({topk(*TRADE, 50, 0.25, 20)}) WHERE rule NOT IN (SELECT rule FROM ({ranked}))")
    all_conf = topk(*ALL_H, 27, 0.25, 300, "conf", keep_trivial=True, generality=False)
    all_nhp = topk(*ALL_H, 27, 0.25, 300)

    def both(spark, sf):
        cube = cube_of(spark, sf, *ALL_H)
        return materialize(mine(cube, 27, 0.25, 300), "rules"), materialize(baselines.rank_by_conf(cube, 27, 0.25, 300), "rules")

    add("trivial_share", lambda spark, sf: explore.trivial_share(both(spark, sf)[1], (5, 20, 100, 300)), " UNION ALL ".join(
        f"SELECT CAST({j} AS INT) AS top, count(*) AS rules, count(*) FILTER (WHERE trivial) AS trivial, CAST(count(*) FILTER (WHERE trivial) AS DOUBLE) / count(*) AS share FROM ({all_conf}) WHERE rank <= {j}" for j in (5, 20, 100, 300)
    ))
    add("rank_boost", lambda spark, sf: explore.rank_boost(*both(spark, sf)), f"SELECT a.rank, a.rule, a.nhp, a.conf, a.nhp - a.conf AS boost, b.rank AS conf_rank FROM ({all_nhp}) a LEFT JOIN ({all_conf}) b USING (rule)")
    add("compare_rankings", lambda spark, sf: ops.compare_rule_sets(*both(spark, sf)), f"""SELECT rule, a.rank AS rank_a, b.rank AS rank_b, CASE WHEN b.rank IS NULL THEN 'a' WHEN a.rank IS NULL THEN 'b' ELSE 'both' END AS found
FROM ({all_nhp}) a FULL JOIN ({all_conf}) b USING (rule)""")
    add("topk_300_trade", lambda spark, sf: trade(spark, sf, 0.001, 0.25, 300), topk(*TRADE, 60, 0.25, 300).replace("supp >= 60", "supp >= (SELECT greatest(1, round(n * 0.001)) FROM total)"))
    seed_columns = ("rule", "supp", "supp_lw", "supp_r", "heff", "conf", "nhp", "trivial")
    seed_sql = f"rule, {COUNTS}, CAST(supp_r AS BIGINT) AS supp_r, CAST(heff AS BIGINT) AS heff, {SCORES['conf']} AS conf, {SCORES['nhp']} AS nhp, trivial"
    add("probe_seed", lambda spark, sf: explore.probe(cube_of(spark, sf, *ALL_H), [SEED]).select(*seed_columns), _scored(ALL_H, f"rule = '{SEED}'", seed_sql))
    add(
        "compare_pair", lambda spark, sf: explore.compare(explore.probe(cube_of(spark, sf, *ALL_H), [SEED, OTHER]), SEED),
        f"""WITH m AS ({_scored(ALL_H, f"rule IN ('{SEED}', '{OTHER}')", seed_sql)}), b AS (SELECT conf AS bc, nhp AS bn FROM m WHERE rule = '{SEED}')
SELECT rule, supp, conf, nhp, conf - bc AS conf_diff, nhp - bn AS nhp_diff, nhp / bn AS nhp_ratio FROM m, b""",
    )
    add("audience", lambda spark, sf: explore.audience(NETWORKS["trade"](spark, sf), AUDIENCE).select("node_id"), f"""{_network("trade")},
reached AS (SELECT DISTINCT e.dst FROM edges e JOIN nodes a ON e.src = a.node_id WHERE a."SEGMENT" = 'BUILDING' AND a."REGION" = 'AFRICA' AND e."FLAG" = 'R')
SELECT node_id FROM nodes JOIN reached ON node_id = dst WHERE coalesce("REGION", '') NOT IN ('ASIA', 'AFRICA')""")
    golden = (
        "Br Ar ArBr W WBr WAr WArBr Bl BlAr BlBr BlBrAr BlW BlWAr BlWBr BlWBrAr Al AlBr AlAr AlArBr AlW AlWBr AlWAr AlWArBr "
        "AlBl AlBlBr AlBlAr AlBlArBr AlBlW AlBlWBr AlBlWAr AlBlWArBr"
    )

    # A has the larger domain: no region is without a nation
    named = {"A": "NATION", "B": "REGION", "W": "FLAG"}

    def visited(visit: int, path: str) -> str:
        steps = [(side or "w", named[a]) for a, side in re.findall("([ABW])([lr]?)", path)]
        columns = [f'"{side}_{a}"' for side, a in steps]
        cells = f"SELECT sum(n) AS n FROM counted WHERE {' AND '.join(f'{c} IS NOT NULL' for c in columns)} GROUP BY {', '.join(columns)}"
        return f"SELECT CAST({visit} AS INT) AS visit, '{' '.join(f'{side}:{a}' for side, a in steps)}' AS path, count(*) AS patterns, CAST(coalesce(sum(n), 0) AS BIGINT) AS edges FROM ({cells})"

    add(
        "lattice_walk", lambda spark, sf: explore.walked(cube_of(spark, sf, *PLACES)),
        f"{_wide(*PLACES[:3])},\ncounted AS MATERIALIZED (SELECT *, count(*) AS n FROM wide GROUP BY ALL)\n" + " UNION ALL ".join(visited(*x) for x in enumerate(golden.split(), 1)),
    )


def layouts_and_preparation(add, cube_of) -> None:
    def split(spark, sf):
        return layout.split(NETWORKS["trade"](spark, sf).select(("REGION",), ("FLAG",)), 8)

    listed = f'{_network("trade")} SELECT row_number() OVER (ORDER BY src, dst, "FLAG") - 1 AS at, src, dst, "FLAG" FROM edges'
    add("layout_edge_list", lambda spark, sf: split(spark, sf).edge_list.select("at", "src", "dst", "FLAG"), listed)
    add("layout_target_side", lambda spark, sf: split(spark, sf).target_side, f'{_network("trade")} SELECT node_id, "REGION" FROM nodes WHERE node_id IN (SELECT dst FROM edges)')

    def targets(spark, sf):
        net = NETWORKS["trade"](spark, sf)
        return layout.targets_of(split(spark, sf), net.nodes.where((F.col("SEGMENT") == "BUILDING") & (F.col("REGION") == "ASIA")))

    add("layout_targets_of", targets, f"""{_network("trade")} SELECT src, dst AS node_id, b."REGION" FROM edges JOIN nodes a ON src = a.node_id JOIN nodes b ON dst = b.node_id WHERE a."SEGMENT" = 'BUILDING' AND a."REGION" = 'ASIA'""")
    for net, node_attrs, edge_attrs in (("trade", ("REGION", "NATION", "BALANCE"), ("FLAG",)), ("copurchase", ("TYPE", "SIZEBAND"), ("STRENGTH",))):
        n, m = len(node_attrs), len(edge_attrs)
        add(f"layout_cells_{net}", lambda spark, sf, x=(net, node_attrs, edge_attrs): layout.cells(NETWORKS[x[0]](spark, sf).select(x[1], x[2])), f"""{_network(net)},
c AS (SELECT count(*) AS e, count(DISTINCT src) AS vs, count(DISTINCT dst) AS vt, (SELECT count(*) FROM nodes) AS v FROM edges),
s AS (SELECT e * {2 * n + m} AS wide, v * {n + 2} + e * {m + 1} + v * {n} AS compact_bound, vs * {n + 2} + e * {m + 1} + vt * {n} AS compact_actual FROM c) SELECT *, compact_actual / CAST(wide AS DOUBLE) AS ratio FROM s""")
    add("net_nearest_edges", lambda spark, sf: _wide_counts(spark, sf, "nearest", ("LABEL", "NORMBAND"), ("SIMBAND",)), edge_counts("nearest", ("LABEL", "NORMBAND"), ("SIMBAND",)))

    def bands(spark, sf):
        rows = list(zip([0, *prepare.AGE_CUTS], [*prepare.AGE_CUTS, 200], prepare.AGE_LABELS))
        return ops.band_join(_table(spark, sf, "part").select("p_partkey", "p_size"), "p_size", spark.createDataFrame(rows, "lo int, hi int, label string")).select("p_partkey", "label")

    cases = " ".join(f"WHEN p_size < {hi} THEN '{label}'" for hi, label in zip(prepare.AGE_CUTS, prepare.AGE_LABELS))
    add("prep_bands", bands, f"SELECT p_partkey, CASE {cases} ELSE '{prepare.AGE_LABELS[-1]}' END AS label FROM part")
    add("prep_strength", lambda spark, sf: NETWORKS["copurchase"](spark, sf).edges.groupBy("STRENGTH").agg(F.count("*").alias("n")), f'{_network("copurchase")} SELECT "STRENGTH", count(*) AS n FROM edges GROUP BY 1')

    def induced(spark, sf):
        net = NETWORKS["follow"](spark, sf)
        return prepare.induce(net, net.nodes.where(F.col("BALANCE").isin("1", "2", "3") & F.col("PREFPRIO").isNotNull()))[1]

    add("prep_induce", induced, f"""{_network("follow")}, k AS (SELECT node_id FROM nodes WHERE "BALANCE" IN ('1', '2', '3') AND "PREFPRIO" IS NOT NULL),
c AS (SELECT (SELECT count(*) FROM k) AS nodes_kept, (SELECT count(*) FROM nodes) AS nodes_all, (SELECT count(*) FROM edges WHERE src IN (SELECT node_id FROM k) AND dst IN (SELECT node_id FROM k)) AS edges_kept, (SELECT count(*) FROM edges) AS edges_all)
SELECT *, CAST(nodes_kept AS DOUBLE) / nodes_all AS node_share, CAST(edges_kept AS DOUBLE) / edges_all AS edge_share FROM c""")
    add("prep_listed", lambda spark, sf: _table(spark, sf, "part").select("p_partkey", prepare.prefer_listed(F.when(F.col("p_size") % 3 == 0, F.lit(" ")).when(F.col("p_size") % 3 == 1, F.col("p_brand")), F.col("p_type")).alias("value")), "SELECT p_partkey, CASE WHEN p_size % 3 = 1 THEN p_brand ELSE p_type END AS value FROM part")
    meant = {"almond": "nut", "antique": "old", "azure": "blue", "navy": "blue", "royal": "blue", "sky": "blue", "red": "warm", "rose": "warm", "green": "cold"}
    mapped = "CASE word " + " ".join(f"WHEN '{a}' THEN '{b}'" for a, b in meant.items()) + " ELSE word END"
    words = "WITH w AS (SELECT DISTINCT p_partkey, unnest(regexp_split_to_array(trim(regexp_replace(lower(p_name), '[^a-z]+', ' ', 'g')), ' ')) AS word FROM part), u AS (SELECT word FROM w GROUP BY 1 HAVING count(*) > 100)"
    add(
        "prep_text_synonyms", lambda spark, sf: prepare.text_category(_table(spark, sf, "part"), "p_partkey", "p_name", 100, synonyms=meant, drop_invalid=True),
        f"""{words}, v AS (SELECT DISTINCT p_partkey, {mapped} AS word FROM w WHERE word IN (SELECT word FROM u)), n AS (SELECT word, count(*) AS n FROM v GROUP BY 1)
SELECT p_partkey, arg_min(word, (-n, word)) AS category FROM v JOIN n USING (word) GROUP BY 1""",
    )
    levels = ["nut", "old", "cold", "warm", "blue"]
    add(
        "prep_text_levels", lambda spark, sf: prepare.text_category(_table(spark, sf, "part"), "p_partkey", "p_name", 100, pick="highest", levels=levels, synonyms=meant),
        f"""{words}, v AS (SELECT DISTINCT p_partkey, {mapped} AS word FROM w WHERE word IN (SELECT word FROM u)),
b AS (SELECT p_partkey, arg_max(word, list_position({levels!r}, word)) AS category FROM v WHERE word IN {tuple(levels)!r} GROUP BY 1) SELECT p.p_partkey, category FROM part p LEFT JOIN b USING (p_partkey)""",
    )


def _wide_counts(spark, sf, net, node_attrs, edge_attrs) -> DataFrame:
    ship_package(spark)
    wide = layout.wide(NETWORKS[net](spark, sf).select(node_attrs, edge_attrs))
    return wide.groupBy(*wide.columns).agg(F.count("*").alias("cnt"))


def surroundings(add, cube_of) -> None:
    def round_trip(spark, sf):
        net = NETWORKS["trade"](spark, sf).select(("REGION", "SEGMENT"), ("FLAG",))
        parts = None
        for fmt in ("parquet", "orc", "json", "csv"):
            path = _folder(spark, fmt)
            files.write_network(net, path, fmt)
            again = files.read_network(spark, path, net.spec, fmt)
            wide = layout.wide(again)
            part = wide.groupBy(*wide.columns).agg(F.count("*").alias("cnt")).withColumn("fmt", F.lit(fmt))
            parts = part if parts is None else parts.unionByName(part)
        return parts

    add("source_round_trip", round_trip, f"SELECT * FROM ({edge_counts('trade', ('REGION', 'SEGMENT'), ('FLAG',))}) CROSS JOIN (SELECT unnest(['parquet', 'orc', 'json', 'csv']) AS fmt)")

    def bucketed(spark, sf):
        name = f"tierules_{uuid.uuid4().hex}"
        net = files.save_bucketed(NETWORKS["trade"](spark, sf).select(("REGION",), ("FLAG",)), name, 8)
        out = materialize(ops.attach_with(net.edges, net.nodes, "merge").groupBy("REGION", "FLAG").agg(F.count("*").alias("n")), "bucketed")
        for side in ("nodes", "edges"):
            spark.sql(f"DROP TABLE {name}_{side}")
        return out

    by_source = f'{_network("trade")} SELECT "REGION", "FLAG", count(*) AS n FROM edges JOIN nodes ON src = node_id GROUP BY ALL'
    add("sink_bucketed", bucketed, by_source)

    def hinted(spark, sf):
        net = NETWORKS["trade"](spark, sf)
        made = [ops.attach_with(net.edges, net.nodes, h).groupBy("REGION", "FLAG").agg(F.count("*").alias("n")).withColumn("strategy", F.lit(h)) for h in ("auto", "broadcast", "merge", "shuffle_hash")]
        return made[0].unionByName(made[1]).unionByName(made[2]).unionByName(made[3])

    add("op_join_strategies", hinted, f"SELECT * FROM ({by_source}) CROSS JOIN (SELECT unnest(['auto', 'broadcast', 'merge', 'shuffle_hash']) AS strategy)")
    add("op_sample_edges", lambda spark, sf: ops.sample_edges(NETWORKS["trade"](spark, sf).edges, 0.1).groupBy("FLAG").agg(F.count("*").alias("n")))
    add("op_distinct_counts", lambda spark, sf: ops.distinct_counts(_table(spark, sf, "lineitem"), "l_returnflag", "l_partkey").select("l_returnflag", "n"), "SELECT l_returnflag, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY 1")

    def entropy(spark, sf):
        net = NETWORKS["follow"](spark, sf)
        side = net.nodes.select("node_id", "REGION", "ACTIVITY")
        ends = net.edges.join(side.select(F.col("node_id").alias("src"), "REGION"), "src").join(side.select(F.col("node_id").alias("dst"), "ACTIVITY"), "dst")
        return ends.groupBy("REGION", "ACTIVITY").agg(F.count("*").alias("n")).groupBy("REGION").agg(F.round(entropy_of()("n"), 9).alias("bits"))

    add("op_udaf_entropy", entropy, f"""{_network("follow")}, c AS (SELECT a."REGION", b."ACTIVITY", count(*) AS n FROM edges JOIN nodes a ON src = a.node_id JOIN nodes b ON dst = b.node_id GROUP BY ALL),
p AS (SELECT "REGION", n / CAST(sum(n) OVER (PARTITION BY "REGION") AS DOUBLE) AS p FROM c) SELECT "REGION", round(-sum(p * log2(p)), 9) AS bits FROM p GROUP BY 1""")

    def submasks(spark, sf):
        spark.udtf.register("tierules_submasks", submasks_of())
        kinds = [F.when(F.col(c) == v, 1 << i).otherwise(0) for i, (c, v) in enumerate(LINE_KINDS)]
        lines = _table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.bit_or(reduce(Column.bitwiseOR, kinds)).alias("mask"))
        orders = _table(spark, sf, "orders").select("o_orderkey").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left")
        masks = orders.groupBy(F.coalesce("mask", F.lit(0)).alias("mask")).agg(F.count("*").alias("n"))
        return spark.sql("SELECT m.mask, s.sub, s.size, m.n FROM {masks} m, LATERAL tierules_submasks(m.mask) s", masks=masks)

    kinds = " | ".join(f"CASE WHEN {c} = '{v}' THEN {1 << i} ELSE 0 END" for i, (c, v) in enumerate(LINE_KINDS))
    add("op_udtf_submasks", submasks, f"""WITH lines AS (SELECT l_orderkey, bit_or({kinds}) AS mask FROM lineitem GROUP BY 1), masks AS (SELECT coalesce(mask, 0) AS mask, count(*) AS n FROM orders LEFT JOIN lines ON o_orderkey = l_orderkey GROUP BY 1)
SELECT CAST(mask AS INT) AS mask, CAST(sub AS INT) AS sub, CAST(bit_count(CAST(sub AS INT)) AS INT) AS size, n FROM masks, range({1 << len(LINE_KINDS)}) r(sub) WHERE sub & mask = sub""")

    def surface(spark, sf):
        register_sql(spark, explore.scores(cube_of(spark, sf, *ALL_H), ("SEGMENT",), ("SEGMENT",)).select("rule", "supp", "supp_lw", "heff"), "tierules_pairs")
        return spark.sql("SELECT rule, nhp(supp, supp_lw, heff) AS nhp, confidence(supp, supp_lw) AS conf FROM tierules_pairs WHERE nhp(supp, supp_lw, heff) > 0.2")

    add("op_sql_surface", surface, f"SELECT rule, nhp, conf FROM ({_scored(ALL_H, only(ALL_H[1], ('SEGMENT',), ('SEGMENT',)), 'rule, ' + SCORES['nhp'] + ' AS nhp, ' + SCORES['conf'] + ' AS conf')}) WHERE nhp > 0.2")


def streaming(add, cube_of) -> None:
    daily = "SELECT time_bucket(INTERVAL 1 DAY, ts) AS window_start, event_type, count(*) AS n FROM events"

    def top(spark, sf):
        counts = streams.tumbling_counts(streams.events(spark, f"{sf}/events.parquet"), "1 day")
        return streams.top_of_window(streams.collect_now(counts, "complete", _folder(spark, "top")), 2)

    add("stream_topk", top, f"SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY window_start ORDER BY n DESC, event_type) AS INT) AS at FROM ({daily} GROUP BY ALL)) q WHERE q.at <= 2".replace("AS at FROM", 'AS "at" FROM').replace("q.at", 'q."at"'))

    def late(spark, sf):
        """Events of the first fortnight come after all others, which come in two batches: a batch's late rows are told
        by the watermark that the batch before it began with."""
        folder = _folder(spark, "late")
        rows = _table(spark, sf, "events")
        cut = F.date_add(F.lit(rows.agg(F.min("ts").cast("date").alias("d")).first()["d"]), 14).cast("timestamp")
        newer = rows.where(F.col("ts") >= cut)
        for name, part in (("a", newer.where("event_id % 2 = 0")), ("b", newer.where("event_id % 2 = 1")), ("c", rows.where(F.col("ts") < cut))):
            part.coalesce(1).write.parquet(f"{folder}/in/part={name}")
        ordered = streams.events(spark, f"{folder}/in", "1 day", maxFilesPerTrigger=1)
        counts = streams.tumbling_counts(ordered, "1 day")
        return streams.collect_now(counts, "append", f"{folder}/out")

    add("stream_late_rows", late, f"""{daily}, (SELECT min(ts)::DATE + 14 AS cut, max(ts) AS newest FROM events) WHERE ts >= cut AND time_bucket(INTERVAL 1 DAY, ts) + INTERVAL 1 DAY <= newest - INTERVAL 1 DAY GROUP BY ALL""")

    def repeated(spark, sf):
        folder, rows = _folder(spark, "repeated"), _table(spark, sf, "events")
        for name in ("a", "b"):
            rows.write.parquet(f"{folder}/in/part={name}")
        once = streams.dedup(streams.events(spark, f"{folder}/in", "3650 days"))
        return streams.collect_now(once.groupBy("event_type").agg(F.count("*").alias("n")), "complete", f"{folder}/out")

    add("stream_dedup", repeated, "SELECT event_type, count(*) AS n FROM events GROUP BY 1")

    def remined(spark, sf):
        ship_package(spark)
        nodes = NETWORKS["session"](spark, sf).nodes.select("node_id", "ETYPE")
        spec, last = NetworkSpec(("ETYPE",), (), frozenset({"ETYPE"})), []

        def mine_one(edges: DataFrame, batch: int) -> None:
            last[:] = [materialize(mine(Network(nodes, edges.select("src", "dst"), spec), 50, 0.1, 20), "remined")]

        streams.mine_each_batch(streams.user_edges(streams.events(spark, f"{sf}/events.parquet")), mine_one, _folder(spark, "remine")).awaitTermination()
        return last[0]

    add("stream_remine", remined, topk("session", ("ETYPE",), (), ("ETYPE",), 50, 0.1, 20))


def register(add, cube_of) -> None:
    for part in (measures_and_supports, results, layouts_and_preparation, surroundings, streaming):
        part(add, cube_of)
