"""The analyst's loop: probe a rule, vary it, compare, look at distributions, find the audience."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tierules.cuboid import Cuboid, base
from tierules.functions.metrics import NHP, REGISTRY, lift, ratio
from tierules.model import Network, TieRule
from tierules.plans import lattice
from tierules.plans.mine import covered, decode, left_patterns, right_supports, score_columns, sides


def _cube(source: Network | Cuboid) -> Cuboid:
    return source if isinstance(source, Cuboid) else base(source)


def probe(source: Network | Cuboid, rules, n_links: int | None = None) -> DataFrame:
    """supp, supp_lw, supp_r, heff, rel_supp, conf, nhp and lift of given rules (texts or TieRules), in one pass.

    Values that no row has give zero support; unknown attributes raise. n_links replaces the denominator of rel_supp.
    """
    cube = _cube(source)
    spec, node, edge = cube.spec, cube.codes.node, cube.codes.edge
    rows = []
    for at, r in enumerate(rules):
        r = TieRule.parse(r) if isinstance(r, str) else r
        (lm, lk), (wm, wk), (rm, rk) = cube.codes.rule_key(r)
        beta = node.bits(spec.mask(r.beta(spec.homophily)))
        rows.append((at, r.text, lm, node.bits(lm), lk, wm, edge.bits(wm), wk, rm, node.bits(rm), rk, beta, r.trivial(spec.homophily)))
    asked = cube.rows.sparkSession.createDataFrame(rows, "rule_id int, rule string, lm int, lb long, lk long, wm int, wb long, wk long, rm int, rb long, rk long, bb long, trivial boolean")

    def hit(present, code, mask, bits, key):
        return F.coalesce(covered(F.col(present), F.col(mask)) & (F.col(code).bitwiseAND(F.col(bits)) == F.col(key)), F.lit(False))

    l, w, r = hit("lnn", "lcode", "lm", "lb", "lk"), hit("wnn", "wcode", "wm", "wb", "wk"), hit("rnn", "rcode", "rm", "rb", "rk")
    same = F.col("lcode").bitwiseAND(F.col("bb")) == F.col("rcode").bitwiseAND(F.col("bb"))
    # the rules are few and the cuboid is small; rows that meet neither the left nor the right side go at once
    pairs = cube.rows.join(F.broadcast(asked), (l & w) | r)

    def total(cond):
        return F.coalesce(F.sum(F.when(cond, F.col("cnt"))), F.lit(0)).cast("long")

    sums = pairs.groupBy("rule_id").agg(total(l & w & r).alias("supp"), total(l & w).alias("supp_lw"), total(r).alias("supp_r"), total(l & w & same & (F.col("bb") != 0)).alias("heff"))
    out = asked.select("rule_id", "rule", "trivial").join(sums, "rule_id", "left").na.fill(0, ["supp", "supp_lw", "supp_r", "heff"])
    supp, lw = F.col("supp"), F.col("supp_lw")
    return out.select("rule_id", "rule", "supp", "supp_lw", "supp_r", "heff", ratio(supp, F.lit(n_links or cube.n_edges)).alias("rel_supp"), ratio(supp, lw).alias("conf"), ratio(supp, lw - F.col("heff")).alias("nhp"), lift(supp, lw, F.col("supp_r"), cube.n_edges).alias("lift"), "trivial")


def walked(source: Network | Cuboid) -> DataFrame:
    """(visit, path, patterns, edges): every attribute set in the order of the walk, smaller domains first, with the
    number of different descriptors that edges have there and of edges that have a value for all of its attributes."""
    cube = _cube(source)
    spec, node, edge = cube.spec, cube.codes.node, cube.codes.edge
    sizes = {a: len(v) for f in (edge, node) for a, v in zip(f.attrs, f.values)}
    rows = []
    for visit, path in lattice.walk(spec, by_domain=sizes):
        l, w, r = ([a for side, a in path if side == x] for x in "lwr")
        lm, wm, rm = spec.mask(l), spec.edge_mask(w), spec.mask(r)
        rows.append((visit, " ".join(f"{side}:{a}" for side, a in path), lm, node.bits(lm), wm, edge.bits(wm), rm, node.bits(rm)))
    sets = cube.rows.sparkSession.createDataFrame(rows, "visit int, path string, lm int, lb long, wm int, wb long, rm int, rb long")
    # the sets are few and the cuboid is small
    present = cube.rows.join(F.broadcast(sets), covered(F.col("lnn"), F.col("lm")) & covered(F.col("wnn"), F.col("wm")) & covered(F.col("rnn"), F.col("rm")))
    keys = [F.col(f"{x}code").bitwiseAND(F.col(f"{x}b")).alias(f"{x}key") for x in "lwr"]
    patterns = present.groupBy("visit", *keys).agg(F.sum("cnt").alias("n"))
    counts = patterns.groupBy("visit").agg(F.count("*").alias("patterns"), F.sum("n").alias("edges"))
    return sets.select("visit", "path").join(counts, "visit", "left").na.fill(0, ["patterns", "edges"])


def variations(source: Network | Cuboid, rule: TieRule | str, kinds=("swap_left", "swap_right", "swap_edge", "swap_sides", "add_left", "add_right", "add_edge", "drop_left", "drop_edge")) -> list[TieRule]:
    """Neighbours of a rule: another value, a further value, one value less, or the sides exchanged."""
    cube = _cube(source)
    rule = TieRule.parse(rule) if isinstance(rule, str) else rule
    values = dict(zip(cube.codes.node.attrs, cube.codes.node.values))
    edge_values = dict(zip(cube.codes.edge.attrs, cube.codes.edge.values))
    out: list[TieRule] = []

    def changed(d, a, v):
        return {**d, a: v}

    def without(d, a):
        return {k: v for k, v in d.items() if k != a}

    for kind in kinds:
        if kind == "swap_left":
            out += [TieRule(changed(rule.lhs, a, v), rule.edge, rule.rhs) for a in rule.lhs for v in values[a] if v != rule.lhs[a]]
        elif kind == "swap_right":
            out += [TieRule(rule.lhs, rule.edge, changed(rule.rhs, a, v)) for a in rule.rhs for v in values[a] if v != rule.rhs[a]]
        elif kind == "swap_edge":
            out += [TieRule(rule.lhs, changed(rule.edge, a, v), rule.rhs) for a in rule.edge for v in edge_values[a] if v != rule.edge[a]]
        elif kind == "swap_sides" and rule.lhs:
            out.append(TieRule(rule.rhs, rule.edge, rule.lhs))
        elif kind == "add_left":
            out += [TieRule(changed(rule.lhs, a, v), rule.edge, rule.rhs) for a in values if a not in rule.lhs for v in values[a]]
        elif kind == "add_right":
            out += [TieRule(rule.lhs, rule.edge, changed(rule.rhs, a, v)) for a in values if a not in rule.rhs for v in values[a]]
        elif kind == "add_edge":
            out += [TieRule(rule.lhs, changed(rule.edge, a, v), rule.rhs) for a in edge_values if a not in rule.edge for v in edge_values[a]]
        elif kind == "drop_left":
            out += [TieRule(without(rule.lhs, a), rule.edge, rule.rhs) for a in rule.lhs]
        elif kind == "drop_edge":
            out += [TieRule(rule.lhs, without(rule.edge, a), rule.rhs) for a in rule.edge]
    seen: set[str] = set()
    return [r for r in out if r.text not in seen and not seen.add(r.text)]


def scores(source: Network | Cuboid, lhs_attrs, rhs_attrs) -> DataFrame:
    """Every rule with just these attributes: its keys, rule, supp, supp_lw, heff, beta, conf, nhp and trivial."""
    cube = _cube(source)
    node, lmask, rmask = cube.codes.node, cube.spec.mask(lhs_attrs), cube.spec.mask(rhs_attrs)
    left = left_patterns(cube, 1, sides(cube, lhs_attrs, ())).where(F.col("lmask") == lmask)
    both = cube.rows.where(covered(F.col("lnn"), F.lit(lmask)) & covered(F.col("rnn"), F.lit(rmask)))
    keys = (F.col("lcode").bitwiseAND(F.lit(node.bits(lmask)).cast("long")).alias("lkey"), F.col("rcode").bitwiseAND(F.lit(node.bits(rmask)).cast("long")).alias("rkey"))
    counted = both.groupBy(*keys).agg(F.sum("cnt").alias("supp")).withColumn("rmask", F.lit(rmask)).join(left, "lkey")
    return decode(cube, score_columns(cube, counted, NHP))


def measures(source: Network | Cuboid, lhs_attrs, rhs_attrs) -> DataFrame:
    """Each measure of each rule with just these attributes."""
    cube = _cube(source)
    out = scores(cube, lhs_attrs, rhs_attrs).join(right_supports(cube, [cube.spec.mask(rhs_attrs)]), ["rmask", "rkey"])
    return out.select("rule", "supp", "supp_lw", "supp_r", *[m.score(cube.n_edges).alias(name) for name, m in REGISTRY.items()])


def rank_boost(by_nhp: DataFrame, by_conf: DataFrame) -> DataFrame:
    """What taking homophily out of the denominator does for the rules found: difference of the scores, and the rank
    that confidence gives them among by_conf (null beyond it)."""
    ranks = by_conf.select("rule", F.col("rank").alias("conf_rank"))
    return by_nhp.join(ranks, "rule", "left").select("rank", "rule", "nhp", "conf", (F.col("nhp") - F.col("conf")).alias("boost"), "conf_rank")


def trivial_share(by_conf: DataFrame, tops) -> DataFrame:
    """Share of trivial rules among the best j by confidence."""
    parts = [by_conf.where(F.col("rank") <= j).agg(F.lit(j).alias("top"), F.count("*").alias("rules"), F.count(F.when(F.col("trivial"), 1)).alias("trivial")) for j in tops]
    return reduce(DataFrame.unionByName, parts).withColumn("share", ratio(F.col("trivial"), F.col("rules")))


def compare(measured: DataFrame, to: str) -> DataFrame:
    """Each probed rule beside the one named `to`: differences of conf and nhp, ratio of nhp."""
    one = measured.where(F.col("rule") == TieRule.parse(to).text).select(F.col("conf").alias("base_conf"), F.col("nhp").alias("base_nhp")).limit(1)
    both = measured.join(F.broadcast(one))
    return both.select("rule", "supp", "conf", "nhp", (F.col("conf") - F.col("base_conf")).alias("conf_diff"), (F.col("nhp") - F.col("base_nhp")).alias("nhp_diff"), ratio(F.col("nhp"), F.col("base_nhp")).alias("nhp_ratio"))


def distribution(net: Network, attr: str, over: str = "nodes") -> DataFrame:
    """Share of each value of attr over nodes, edge sources or edge targets."""
    side = net.nodes.select("node_id", F.col(attr).cast("string").alias("value"))
    if over != "nodes":
        end = {"edges_src": "src", "edges_dst": "dst"}[over]
        side = net.edges.select(F.col(end).alias("node_id")).join(side, "node_id")
    counts = side.groupBy("value").agg(F.count("*").alias("n"))
    # one row a value: the window is over the aggregate
    return counts.withColumn("share", ratio(F.col("n"), F.sum("n").over(Window.partitionBy(F.lit(1)))))


def skew_check(source: Network | Cuboid, rules) -> DataFrame:
    """nhp beside the share of targets that meet the right side anyway, and lift."""
    cube = _cube(source)
    measured = probe(cube, rules)
    return measured.select("rule", "nhp", ratio(F.col("supp_r"), F.lit(cube.n_edges)).alias("base_share"), "lift")


def homophily_index(source: Network | Cuboid) -> DataFrame:
    """Per node attribute: share of edges with equal values, the share that chance would give, and their ratio."""
    cube = _cube(source)
    parts = None
    for i, a in enumerate(cube.codes.node.attrs):
        l, r = cube.codes.node.get(F.col("lcode"), i), cube.codes.node.get(F.col("rcode"), i)
        known = cube.rows.where((l != 0) & (r != 0)).select(l.alias("l"), r.alias("r"), "cnt")
        left, right = known.groupBy(F.col("l").alias("v")).agg(F.sum("cnt").alias("nl")), known.groupBy(F.col("r").alias("v")).agg(F.sum("cnt").alias("nr"))
        chance = left.join(right, "v").agg(F.sum(F.col("nl") * F.col("nr")).alias("products"))
        same = known.agg(F.sum(F.when(F.col("l") == F.col("r"), F.col("cnt")).otherwise(0)).alias("same"), F.sum("cnt").alias("n"))
        part = same.join(F.broadcast(chance)).select(F.lit(a).alias("attr"), ratio(F.col("same"), F.col("n")).alias("same_share"), ratio(F.col("products"), F.col("n") * F.col("n")).alias("chance_share"))
        parts = part if parts is None else parts.unionByName(part)
    return parts.withColumn("ratio", F.try_divide("same_share", "chance_share"))


def _meets(df: DataFrame, descriptor: dict[str, str]):
    cond = F.lit(True)
    for a, v in descriptor.items():
        cond = cond & F.coalesce(F.col(a).cast("string") == v, F.lit(False))
    return cond


def audience(net: Network, rule: TieRule | str) -> DataFrame:
    """Nodes to address: targets of edges that meet l and w, which have neither r nor l's values on the conflict set."""
    rule = TieRule.parse(rule) if isinstance(rule, str) else rule
    sources = net.nodes.where(_meets(net.nodes, rule.lhs)).select(F.col("node_id").alias("src"))
    reached = net.edges.where(_meets(net.edges, rule.edge)).join(sources, "src", "left_semi").select(F.col("dst").alias("node_id")).distinct()
    beta = rule.beta(net.spec.homophily)
    open_nodes = net.nodes.where(~_meets(net.nodes, rule.rhs))
    if beta:
        open_nodes = open_nodes.where(~_meets(net.nodes, {a: rule.lhs[a] for a in beta}))
    return open_nodes.join(reached, "node_id", "left_semi")


def coverage(source: Network | Cuboid, rules) -> DataFrame:
    """Edges that at least one of the rules describes, of all edges."""
    cube = _cube(source)
    node, edge = cube.codes.node, cube.codes.edge
    hit = F.lit(False)
    for r in rules:
        r = TieRule.parse(r) if isinstance(r, str) else r
        cond = F.lit(True)
        for (mask, key), present, code, fields in zip(cube.codes.rule_key(r), ("lnn", "wnn", "rnn"), ("lcode", "wcode", "rcode"), (node, edge, node)):
            cond = cond & covered(F.col(present), F.lit(mask)) & (F.col(code).bitwiseAND(F.lit(fields.bits(mask)).cast("long")) == F.lit(-1 if key is None else key).cast("long"))
        hit = hit | cond
    return cube.rows.agg(F.coalesce(F.sum(F.when(hit, F.col("cnt"))), F.lit(0)).cast("long").alias("covered"), F.coalesce(F.sum("cnt"), F.lit(0)).cast("long").alias("edges")).withColumn("share", ratio(F.col("covered"), F.col("edges")))


def mixing_matrix(net: Network, attr: str, values=None) -> DataFrame:
    """Number of edges by source value (rows) and target value (columns)."""
    side = net.nodes.select("node_id", F.col(attr).cast("string").alias("value"))
    ends = net.edges.join(side.withColumnsRenamed({"node_id": "src", "value": "source_value"}), "src").join(side.withColumnsRenamed({"node_id": "dst", "value": "target_value"}), "dst")
    grouped = ends.groupBy("source_value")
    return (grouped.pivot("target_value", list(values)) if values else grouped.pivot("target_value")).count().na.fill(0)
