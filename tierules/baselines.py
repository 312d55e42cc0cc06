"""The methods that the pruned miner is compared with; all return the same rules on the same input."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierules.cuboid import Cuboid, base
from tierules.functions.metrics import CONF, NHP, Metric
from tierules.layout import wide
from tierules.model import Network, resolve_min_supp
from tierules.plans.lattice import masks_by_size
from tierules.plans.mine import KEY, LEFT, Report, covered, decode, mine, most_general, rank, score_columns
from tierules.plans.store import materialize, ship_package


def by_definition(source: Network | Cuboid, min_supp=50, threshold: float = 0.5, k: int | None = 100, allow_empty_lhs: bool = True) -> DataFrame:
    """Every rule counted from the raw edges by grouping sets, scored by its definition and compared with each other
    rule of its right side. Nothing of the miner's codes, counting, scoring or pruning is used. For small networks."""
    net = source.net if isinstance(source, Cuboid) else source
    spec, edges = net.spec, wide(net)
    names = edges.columns
    counted = edges.select(*[F.col(c).cast("string").alias(c) for c in names]).cube(*names).agg(F.count("*").alias("supp"), F.grouping_id().alias("gid"))
    inside = {c: F.col("gid").bitwiseAND(F.lit(1 << (len(names) - 1 - i)).cast("long")) == 0 for i, c in enumerate(names)}
    known = counted
    for c in names:
        known = known.where(~inside[c] | F.col(c).isNotNull())

    def items(conditions: dict) -> Column:
        """attribute:value of the columns whose condition holds, by name of attribute."""
        return F.array_compact(F.array(*[F.when(conditions[c], F.concat(F.lit(c[2:] + ":"), F.col(c))) for c in sorted(conditions)])) if conditions else F.array().cast("array<string>")

    def side(prefix: str) -> Column:
        return items({c: inside[c] for c in names if c.startswith(prefix)})

    conflict = {f"l_{a}": inside[f"l_{a}"] & inside[f"r_{a}"] & (F.col(f"l_{a}") != F.col(f"r_{a}")) for a in spec.node_attrs if a in spec.homophily}
    trivial = F.lit(True)
    for a in spec.node_attrs:
        repeated = inside[f"l_{a}"] & (F.col(f"l_{a}") == F.col(f"r_{a}")) if a in spec.homophily else F.lit(False)
        trivial = trivial & (~inside[f"r_{a}"] | repeated)
    cells = known.select(side("l_").alias("l"), side("w_").alias("w"), side("r_").alias("r"), items(conflict).alias("beta"), trivial.alias("trivial"), "supp")
    text = {c: F.array_join(c, ", ") for c in "lwr"}
    cells = materialize(cells.withColumns({f"{c}_text": text[c] for c in "lwr"}), "cells")
    supp = resolve_min_supp(min_supp, net.edges.count() if isinstance(min_supp, float) else 1)
    of_left = cells.where(F.size("r") == 0).select("l_text", "w_text", F.col("supp").alias("supp_lw"))
    of_beta = cells.where(F.size("r") > 0).select("l_text", "w_text", F.col("r_text").alias("beta_text"), F.col("supp").alias("same"))
    rules = cells.where(F.size("r") > 0).withColumn("beta_text", F.array_join("beta", ", ")).join(of_left, ["l_text", "w_text"])
    rules = rules.join(of_beta, ["l_text", "w_text", "beta_text"], "left").withColumn("heff", F.when(F.size("beta") == 0, F.lit(0).cast("long")).otherwise(F.coalesce("same", F.lit(0))))
    rest = F.col("supp_lw") - F.col("heff")
    rules = rules.withColumns({"conf": F.col("supp").cast("double") / F.col("supp_lw").cast("double"), "nhp": F.when(rest != 0, F.col("supp").cast("double") / rest.cast("double"))}).withColumn("score", F.col("nhp"))
    arrow = F.when(F.size("w") == 0, F.lit(") -> (")).otherwise(F.concat(F.lit(") -["), F.col("w_text"), F.lit("]-> (")))
    good = rules.where((F.col("supp") >= supp) & (F.col("score") >= threshold) & ~F.col("trivial")).withColumn("rule", F.concat(F.lit("("), F.col("l_text"), arrow, F.col("r_text"), F.lit(")")))
    if not allow_empty_lhs:
        good = good.where(F.size("l") > 0)
    good = materialize(good, "good")
    other = good.select(F.col("r_text").alias("r2"), F.col("l").alias("l2"), F.col("w").alias("w2"))
    within = (F.size(F.array_except("l2", "l")) == 0) & (F.size(F.array_except("w2", "w")) == 0) & (F.size("l2") + F.size("w2") < F.size("l") + F.size("w"))
    return rank(good.join(other, (F.col("r_text") == F.col("r2")) & within, "left_anti"), k)


def _finish(cube: Cuboid, rules: DataFrame, supp: int, threshold: float, k: int | None, metric: Metric, allow_empty_lhs: bool) -> DataFrame:
    good = rules.where((F.col("supp") >= supp) & (F.col("score") >= threshold) & ~F.col("trivial"))
    if not allow_empty_lhs:
        good = good.where(F.col("lmask") != 0)
    return rank(decode(cube, most_general(cube, materialize(good, "good"))), k)


def _frequent(cube: Cuboid, supp: int, report: Report | None) -> DataFrame:
    """All frequent value combinations over the three sides, level by level, pruned by support only."""
    spec, codes = cube.spec, cube.codes
    n, m = len(spec.node_attrs), len(spec.edge_attrs)
    triples = [(a, b, c) for a in range(1 << n) for b in range(1 << m) for c in range(1 << n)]
    found: list[DataFrame] = []
    rows = cube.rows.select("lcode", "wcode", "rcode", "lnn", "wnn", "rnn", "cnt")
    for level in range(2 * n + m + 1):
        masks = [t for t in triples if sum(x.bit_count() for x in t) == level]

        def parent(a, b, c):
            if c:
                return a, b, c & (c - 1)
            return (a, b & (b - 1), 0) if b else (a & (a - 1), 0, 0)

        names = ("lmask", "wmask", "rmask", "plm", "pwm", "prm"), ("lbits", "wbits", "rbits", "plb", "pwb", "prb")
        picks = []
        for a, b, c in masks:
            x, y, z = parent(a, b, c)
            sets, bits = (a, b, c, x, y, z), (codes.node.bits(a), codes.edge.bits(b), codes.node.bits(c), codes.node.bits(x), codes.edge.bits(y), codes.node.bits(z))
            picks.append("named_struct(" + ", ".join([f"'{k}', {v}" for k, v in zip(names[0], sets)] + [f"'{k}', {v}L" for k, v in zip(names[1], bits)]) + ")")
        spread = rows.withColumn("p", F.explode(F.expr(f"array({', '.join(picks)})"))).select(*rows.columns, "p.*")
        spread = spread.where(covered(F.col("lnn"), F.col("lmask")) & covered(F.col("wnn"), F.col("wmask")) & covered(F.col("rnn"), F.col("rmask")))
        if found:
            spread = spread.withColumns({"plk": F.col("lcode").bitwiseAND(F.col("plb")), "pwk": F.col("wcode").bitwiseAND(F.col("pwb")), "prk": F.col("rcode").bitwiseAND(F.col("prb"))})
            alive = found[-1].select(F.col("lmask").alias("plm"), F.col("lkey").alias("plk"), F.col("wmask").alias("pwm"), F.col("wkey").alias("pwk"), F.col("rmask").alias("prm"), F.col("rkey").alias("prk"))
            spread = spread.join(alive, ["plm", "plk", "pwm", "pwk", "prm", "prk"], "left_semi")
        keyed = spread.select("lmask", F.col("lcode").bitwiseAND(F.col("lbits")).alias("lkey"), "wmask", F.col("wcode").bitwiseAND(F.col("wbits")).alias("wkey"), "rmask", F.col("rcode").bitwiseAND(F.col("rbits")).alias("rkey"), "cnt")
        counted = materialize(keyed.groupBy(*KEY).agg(F.sum("cnt").alias("supp")), "cells")
        part = counted.where(F.col("supp") >= supp)
        if report is not None:
            sizes = counted.agg(F.count("*").alias("n"), F.count(F.when(F.col("supp") >= supp, 1)).alias("f")).first()
            report.waves.append({"wave": f"level{level}", "examined": sizes["n"], "frequent": sizes["f"]})
        found.append(part)
    return reduce(DataFrame.unionByName, found)


def _attach(cube: Cuboid, cells: DataFrame, histograms: DataFrame, metric: Metric) -> DataFrame:
    """Rules out of frequent cells: those with a right side, with the supports of their parts."""
    rules = cells.where(F.col("rmask") != 0)
    lw = cells.where(F.col("rmask") == 0).select(*LEFT, F.col("supp").alias("supp_lw"))
    out = rules.join(lw, LEFT).join(histograms, LEFT)
    if metric.needs_r:
        out = out.join(cells.where((F.col("lmask") == 0) & (F.col("wmask") == 0)).select("rmask", "rkey", F.col("supp").alias("supp_r")), ["rmask", "rkey"])
    return score_columns(cube, out, metric)


def _histograms(cube: Cuboid, supp: int) -> DataFrame:
    from tierules.plans.mine import left_patterns, sides

    return left_patterns(cube, supp, sides(cube)).select(*LEFT, "hist")


def wide_iceberg(source: Network | Cuboid, min_supp=50, threshold: float = 0.5, k: int | None = 100, metric: Metric = NHP, allow_empty_lhs: bool = True, report: Report | None = None) -> DataFrame:
    """One table of both ends and the edge; all frequent combinations; scores and ranks afterwards."""
    cube = source if isinstance(source, Cuboid) else base(source)
    supp = resolve_min_supp(min_supp, cube.n_edges)
    cells = materialize(_frequent(cube, supp, report), "frequent")
    return _finish(cube, _attach(cube, cells, _histograms(cube, supp), metric), supp, threshold, k, metric, allow_empty_lhs)


def split_iceberg(source: Network | Cuboid, min_supp=50, threshold: float = 0.5, k: int | None = 100, metric: Metric = NHP, allow_empty_lhs: bool = True, report: Report | None = None) -> DataFrame:
    """Three tables: keys of a source side weighted by out-degree, of a target side by in-degree, and an edge list
    that only meets keys frequent on both sides."""
    cube = source if isinstance(source, Cuboid) else base(source)
    supp = resolve_min_supp(min_supp, cube.n_edges)
    codes, n, m = cube.codes, len(cube.spec.node_attrs), len(cube.spec.edge_attrs)

    def side(code: str, present: str, mask: str, key: str, masks, bits) -> DataFrame:
        from tierules.plans.mine import mask_rows

        weighted = cube.rows.groupBy(code, present).agg(F.sum("cnt").alias("cnt"))
        spread = weighted.select(code, present, "cnt", F.explode(mask_rows(list(masks), bits)).alias("p")).where(covered(F.col(present), F.col("p.mask")))
        keyed = spread.select(F.col(code), F.col("p.mask").alias(mask), F.col(code).bitwiseAND(F.col("p.bits")).alias(key), "cnt")
        counted = materialize(keyed.groupBy(mask, key).agg(F.sum("cnt").alias("supp")), "side")
        alive = counted.where(F.col("supp") >= supp).select(mask, key)
        if report is not None:
            sizes = counted.agg(F.count("*").alias("n"), F.count(F.when(F.col("supp") >= supp, 1)).alias("f")).first()
            report.waves.append({"wave": f"side_{mask}", "examined": sizes["n"], "frequent": sizes["f"]})
        return materialize(keyed.select(code, mask, key).join(alive, [mask, key], "left_semi"), "side")

    left = side("lcode", "lnn", "lmask", "lkey", range(1 << n), codes.node.bits)
    right = side("rcode", "rnn", "rmask", "rkey", range(1 << n), codes.node.bits)
    edge = side("wcode", "wnn", "wmask", "wkey", range(1 << m), codes.edge.bits)
    # left keys meet the edge list first; (l, w) pairs that are rare go no further
    lw_rows = cube.rows.select("lcode", "wcode", "rcode", "cnt").join(left, "lcode").join(edge, "wcode")
    lw = lw_rows.groupBy(*LEFT).agg(F.sum("cnt").alias("supp")).where(F.col("supp") >= supp)
    lw = materialize(lw, "pairs")
    wide = lw_rows.join(lw.select(*LEFT), LEFT, "left_semi").join(right, "rcode")
    counted = materialize(wide.groupBy(*KEY).agg(F.sum("cnt").alias("supp")), "cells")
    if report is not None:
        sizes = counted.agg(F.count("*").alias("n"), F.count(F.when(F.col("supp") >= supp, 1)).alias("f")).first()
        report.waves.append({"wave": "joined", "examined": sizes["n"], "frequent": sizes["f"]})
    cells = counted.where(F.col("supp") >= supp)
    return _finish(cube, _attach(cube, cells, _histograms(cube, supp), metric), supp, threshold, k, metric, allow_empty_lhs)


def frequent_sets(source: Network | Cuboid, min_supp=50, threshold: float = 0.5, k: int | None = 100, metric: Metric = NHP, allow_empty_lhs: bool = True, report: Report | None = None) -> DataFrame:
    """Frequent item sets by joining sets that differ in their last item; rules are made of them afterwards.

    An item is one attribute's value on one side, numbered by place and code. A candidate joins two frequent sets
    with the same items but the last, and all its subsets must be frequent.
    """
    cube = source if isinstance(source, Cuboid) else base(source)
    supp = resolve_min_supp(min_supp, cube.n_edges)
    codes = cube.codes
    n, m = len(cube.spec.node_attrs), len(cube.spec.edge_attrs)
    span = 1 + max(max((len(v) for v in codes.node.values), default=1), max((len(v) for v in codes.edge.values), default=1))
    items = []
    for i in range(n):
        items.append(F.when(codes.node.get(F.col("lcode"), i) > 0, codes.node.get(F.col("lcode"), i) + i * span))
    for j in range(m):
        items.append(F.when(codes.edge.get(F.col("wcode"), j) > 0, codes.edge.get(F.col("wcode"), j) + (n + j) * span))
    for i in range(n):
        items.append(F.when(codes.node.get(F.col("rcode"), i) > 0, codes.node.get(F.col("rcode"), i) + (n + m + i) * span))
    baskets = materialize(cube.rows.select(F.monotonically_increasing_id().alias("row"), "cnt", F.array_compact(F.array(*items)).alias("items")), "baskets")
    singles = baskets.select("cnt", F.explode("items").alias("item")).groupBy("item").agg(F.sum("cnt").alias("supp"))
    found = [materialize(singles.where(F.col("supp") >= supp).select(F.array("item").alias("set"), "supp"), "sets")]
    while True:
        last = found[-1].select("set", F.slice("set", 1, F.size("set") - 1).alias("head"), F.element_at("set", -1).alias("tail"))
        pairs = last.alias("x").join(last.alias("y"), (F.col("x.head") == F.col("y.head")) & (F.col("x.tail") < F.col("y.tail")))
        # two values of one attribute never meet
        pairs = pairs.where(F.expr(f"x.tail div {span} <> y.tail div {span}")).select(F.concat("x.set", F.array("y.tail")).alias("set"))
        size = len(found) + 1
        if size > 2:
            subsets = pairs.withColumn("gone", F.explode(F.sequence(F.lit(1), F.lit(size)))).select("set", F.expr("filter(set, (v, i) -> i + 1 <> gone)").alias("sub"))
            whole = subsets.join(found[-1].select(F.col("set").alias("sub")), "sub", "left_semi").groupBy("set").agg(F.count("*").alias("n")).where(F.col("n") == size)
            pairs = whole.select("set")
        candidates = materialize(pairs, "candidates")
        # each basket lists only candidates that start with its own pairs of items
        keyed = candidates.select("set", F.element_at("set", 1).alias("a"), F.element_at("set", 2).alias("b"))
        twos = baskets.select("items", "cnt", F.explode("items").alias("a")).select("items", "cnt", "a", F.explode("items").alias("b")).where(F.col("a") < F.col("b"))
        counted = twos.join(keyed, ["a", "b"]).where(F.size(F.array_except("set", "items")) == 0).groupBy("set").agg(F.sum("cnt").alias("supp"))
        part = materialize(counted.where(F.col("supp") >= supp), "sets")
        sizes = part.count()
        if report is not None:
            report.waves.append({"wave": f"sets{size}", "examined": candidates.count(), "frequent": sizes})
        if not sizes:
            break
        found.append(part)
    sets = reduce(DataFrame.unionByName, found)

    def side_key(first: int, count: int, fields):
        mask = F.aggregate("set", F.lit(0), lambda acc, v: acc + sum_when(v, first, count, lambda i: F.lit(1 << i), F.lit(0)))
        key = F.aggregate("set", F.lit(0).cast("long"), lambda acc, v: acc + sum_when(v, first, count, lambda i: F.shiftleft(v % span, fields.shifts[i]), F.lit(0).cast("long")))
        return mask, key

    def sum_when(v, first, count, value, zero):
        out = zero
        for i in range(count):
            out = F.when(F.floor(v / span) == first + i, value(i)).otherwise(out)
        return out

    columns = []
    for name, first, count, fields in (("l", 0, n, codes.node), ("w", n, m, codes.edge), ("r", n + m, n, codes.node)):
        mask, key = side_key(first, count, fields)
        columns += [mask.alias(f"{name}mask"), key.alias(f"{name}key")]
    cells = sets.select(*columns, "supp")
    whole = cube.rows.sparkSession.createDataFrame([(0, 0, 0, 0, 0, 0, cube.n_edges)], "lmask int, lkey long, wmask int, wkey long, rmask int, rkey long, supp long")
    cells = materialize(cells.unionByName(whole), "frequent")
    return _finish(cube, _attach(cube, cells, _histograms(cube, supp), metric), supp, threshold, k, metric, allow_empty_lhs)


def rank_by_conf(source: Network | Cuboid, min_supp=50, threshold: float = 0.5, k: int | None = 100, **options) -> DataFrame:
    """Top k by confidence, trivial rules included, none suppressed by generality of others' scores but conf's."""
    return mine(source, min_supp, threshold, k, metric=CONF, keep_trivial=True, generality=options.pop("generality", False), **options)


def conf_then_filter(source: Network | Cuboid, min_supp=50, threshold: float = 0.5, k: int = 100, overfetch: int = 1000, **options) -> DataFrame:
    """The first k non-trivial rules among the `overfetch` best by confidence; better ones beyond those are missed."""
    top = rank_by_conf(source, min_supp, threshold, overfetch, **options).where(~F.col("trivial")).drop("rank")
    return rank(top, k)


def missed(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Rules of truth that found lacks."""
    return truth.join(found.select("rule"), "rule", "left_anti")


def subtree(source: Network | Cuboid, min_supp=50, threshold: float = 0.5, k: int | None = 100, allow_empty_lhs: bool = True, most_rows: int = 200_000) -> DataFrame:
    """Right growth inside one task per frequent left side: a second physical strategy, with one shuffle.

    Groups of more than most_rows distinct right profiles go by waves instead.
    """
    import pandas as pd

    from tierules.plans.lattice import open_h2, right_parent
    from tierules.plans.mine import left_patterns, sides, spread_left

    cube = source if isinstance(source, Cuboid) else base(source)
    supp = resolve_min_supp(min_supp, cube.n_edges)
    ship_package(cube.rows.sparkSession)
    spec, codes = cube.spec, cube.codes
    n = len(spec.node_attrs)
    lw = left_patterns(cube, supp, sides(cube))
    if not allow_empty_lhs:
        lw = lw.where(F.col("lmask") != 0)
    masks = [(a, b) for la in masks_by_size(n, (1 << n) - 1) for a in la if a or allow_empty_lhs for lb in masks_by_size(len(spec.edge_attrs), (1 << len(spec.edge_attrs)) - 1) for b in lb]
    grouped = materialize(spread_left(cube, lw, masks).groupBy(*LEFT, "rcode", "rnn").agg(F.sum("cnt").alias("cnt")), "groups")
    widest = grouped.groupBy(*LEFT).count().agg(F.max("count").alias("n")).first()["n"] or 0
    if widest > most_rows:
        return mine(cube, supp, threshold, k, dynamic=False, allow_empty_lhs=allow_empty_lhs)
    right_masks = [m for level in masks_by_size(n, (1 << n) - 1)[1:] for m in level]
    bits = {m: codes.node.bits(m) for m in right_masks}
    fields = [(i, codes.node.field_bits(i)) for i in range(n) if spec.homophily_mask >> i & 1]
    joined = grouped.join(lw.select(*LEFT, "supp_lw", F.map_entries("hist").alias("hist")), LEFT)

    def grow(pdf: pd.DataFrame) -> pd.DataFrame:
        first = pdf.iloc[0]
        lmask, lkey, total = int(first["lmask"]), int(first["lkey"]), int(first["supp_lw"])
        hist = {int(e["key"]): int(e["value"]) for e in first["hist"]}
        code, present, cnt = pdf["rcode"].to_numpy(), pdf["rnn"].to_numpy(), pdf["cnt"].to_numpy()
        rows, extend = [], {0: {0}}
        for m in right_masks:
            p = right_parent(spec, lmask, m)
            if p not in extend:
                continue
            inside = (present & m) == m
            if p:
                inside &= pd.Series(code & bits[p]).isin(extend[p]).to_numpy()
            sums = pd.Series(cnt[inside]).groupby(code[inside] & bits[m]).sum()
            alive = set()
            for key, c in sums[sums >= supp].items():
                beta = sum(1 << i for i, b in fields if lmask >> i & 1 and m >> i & 1 and (lkey & b) != (key & b))
                heff = sum(v for mm, v in hist.items() if mm & beta == beta) if beta else 0
                trivial = beta == 0 and m & lmask & spec.homophily_mask == m
                if c / (total - heff) >= threshold:
                    alive.add(key)
                    if not trivial:
                        rows.append((lmask, lkey, int(first["wmask"]), int(first["wkey"]), m, int(key), int(c), total))
                elif trivial and open_h2(spec, lmask, m, (1 << n) - 1):
                    alive.add(key)
            if alive:
                extend[m] = alive
        return pd.DataFrame(rows, columns=[*KEY, "supp", "supp_lw"])

    schema = "lmask int, lkey long, wmask int, wkey long, rmask int, rkey long, supp long, supp_lw long"
    rules = joined.groupBy(*LEFT).applyInPandas(grow, schema).join(lw.select(*LEFT, "hist"), LEFT)
    return _finish(cube, score_columns(cube, rules, NHP), supp, threshold, k, NHP, allow_empty_lhs)
