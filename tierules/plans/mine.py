"""The pruned miner, as waves of DataFrame jobs over the base cuboid.

1. Left waves: frequent (l, w) with their support and match histogram: edges by the homophily attributes of l that
   agree on both ends. The homophily effect of any rule is a sum over that histogram, however rare it is.
2. Right waves: rules with 1, 2, ... right attributes. A key is counted only if its parent in the dynamic order may be
   extended: it is frequent, and it reaches the threshold or is trivial with a homophily twin left to add. A wave first
   adds up the cuboid by the right values it needs, under right parents that are still open, and only then spreads it
   over left patterns; both shrink from wave to wave.
3. Rising threshold: after each wave the k best confirmed rules lift the threshold of extension (not of
   generality). A key below it, but above the user's, stays open only if it may lead to a more general rule of a right
   side that others are extended to; so whatever could make a later rule redundant is counted, and there is nothing to
   look up afterwards. What is open is always a part of what the fixed threshold leaves open.
4. Redundant rules go: those with a more general rule of the same right side that meets the user's thresholds.

Small cuboids go through one task instead (plans/local.py). One job a wave, and with a rising threshold one more that brings at most k scores to the driver; frontiers are tables.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from tierules.cuboid import Cuboid, base
from tierules.functions.metrics import NHP, REGISTRY, Metric, conf, nhp
from tierules.model import Network, resolve_min_supp
from tierules.plans import local
from tierules.plans.lattice import masks_by_size, open_h2, right_parent
from tierules.plans.local import LOCAL_ROWS
from tierules.plans.store import materialize, ship_package

KEY = ["lmask", "lkey", "wmask", "wkey", "rmask", "rkey"]
LEFT = KEY[:4]
FUSED_MASKS = 64
#: open keys from which a job that lifts the threshold is worth its time; the answer is the same
LIFT_KEYS = 50_000


@dataclass
class Report:
    """What a run counted: per wave, keys examined, trivial ones among them, frequent ones and extended ones."""

    waves: list[dict] = field(default_factory=list)
    threshold: float | None = None

    @property
    def examined(self) -> int:
        return sum(w["examined"] for w in self.waves)

    @property
    def trivial_examined(self) -> int:
        return sum(w.get("trivial", 0) for w in self.waves)

    @property
    def fringe(self) -> int:
        """Keys that were counted and go no further: rare ones, weak ones and those without an attribute to add."""
        return sum(w["examined"] - w.get("open", w["frequent"]) for w in self.waves)

    def stopped(self) -> dict[str, int]:
        """What ended at its own threshold: too few edges, or a score below the user's threshold."""
        return {cause: sum(w.get(cause, 0) for w in self.waves) for cause in ("rare", "weak")}

    @property
    def peak_frontier(self) -> int:
        return max((w["frequent"] for w in self.waves), default=0)


def mask_rows(masks: list[int], bits) -> Column:
    """Array of (mask, bits of its fields) to explode."""
    return F.expr("array(" + ", ".join(f"named_struct('mask', {m}, 'bits', {bits(m)}L)" for m in masks) + ")")


def covered(present: Column, mask: Column) -> Column:
    return present.bitwiseAND(mask) == mask


@dataclass(frozen=True)
class Sides:
    """Attribute masks that may stand on each side."""

    l: int
    w: int
    r: int


def sides(cube: Cuboid, lhs_attrs=None, edge_attrs=None, rhs_attrs=None) -> Sides:
    s = cube.spec
    return Sides(
        s.mask(s.node_attrs if lhs_attrs is None else lhs_attrs), s.edge_mask(s.edge_attrs if edge_attrs is None else edge_attrs), s.mask(s.node_attrs if rhs_attrs is None else rhs_attrs)
    )


def _left_picks(cube: Cuboid, pairs: list[tuple[int, int]]) -> Column:
    """Array of left and edge masks with the bits of their fields, to explode; one expression, whatever its length."""
    h, node, edge = cube.spec.homophily_mask, cube.codes.node.bits, cube.codes.edge.bits
    return F.expr("array(" + ", ".join(f"named_struct('lmask', {a}, 'lbits', {node(a)}L, 'wmask', {b}, 'wbits', {edge(b)}L, 'hmask', {a & h})" for a, b in pairs) + ")")


def _left_keys() -> tuple[Column, ...]:
    """The left keys of rows of the cuboid under a pick p of _left_picks()."""
    lkey, wkey = F.col("lcode").bitwiseAND(F.col("p.lbits")), F.col("wcode").bitwiseAND(F.col("p.wbits"))
    return F.col("p.lmask").alias("lmask"), lkey.alias("lkey"), F.col("p.wmask").alias("wmask"), wkey.alias("wkey")


def left_patterns(cube: Cuboid, min_supp: int, allowed: Sides, report: Report | None = None, fused: int = FUSED_MASKS) -> DataFrame:
    """(lmask, lkey, wmask, wkey, supp_lw, hist): all frequent left sides with edge descriptors, the empty one too.

    Up to `fused` mask pairs are counted in one job; more go level by level, extending survivors only.
    """
    spec = cube.spec
    rows = cube.rows.groupBy("lcode", "wcode", "lnn", "wnn", "mm").agg(F.sum("cnt").alias("cnt"))
    lmasks = [m for level in masks_by_size(len(spec.node_attrs), allowed.l) for m in level]
    wmasks = [m for level in masks_by_size(len(spec.edge_attrs), allowed.w) for m in level]
    pairs = [(a, b) for a in lmasks for b in wmasks]
    levels = [pairs] if len(pairs) <= fused else [[p for p in pairs if p[0].bit_count() + p[1].bit_count() == k] for k in range(max(a.bit_count() + b.bit_count() for a, b in pairs) + 1)]
    found = None
    for level in levels:
        picks = _left_picks(cube, level)
        spread = rows.select("lcode", "wcode", "lnn", "wnn", "mm", "cnt", F.explode(picks).alias("p")).where(covered(F.col("lnn"), F.col("p.lmask")) & covered(F.col("wnn"), F.col("p.wmask")))
        keyed = spread.select(*_left_keys(), F.col("mm").bitwiseAND(F.col("p.hmask")).alias("mm"), "cnt")
        if found is not None and len(levels) > 1:
            keyed = _with_left_parent(cube, keyed, found, level)
        cells = keyed.groupBy(*LEFT, "mm").agg(F.sum("cnt").alias("cnt"))
        counted = cells.groupBy(*LEFT).agg(F.sum("cnt").alias("supp_lw"), F.map_from_entries(F.collect_list(F.struct("mm", "cnt"))).alias("hist"))
        seen = Observation()
        counted = counted.observe(seen, F.count(F.lit(1)).alias("examined"), F.count(F.when(F.col("supp_lw") >= min_supp, 1)).alias("frequent"))
        part = materialize(counted.where(F.col("supp_lw") >= min_supp), "left")
        if report is not None:
            report.waves.append({"wave": f"left{len(report.waves)}", **_observed(seen, ("examined", "frequent"))})
        found = part if found is None else found.unionByName(part)
    return found


def _observed(seen: Observation, names) -> dict:
    got = seen.get
    return {n: int(got.get(n) or 0) for n in names}


def _with_left_parent(cube: Cuboid, keyed: DataFrame, found: DataFrame, level) -> DataFrame:
    """Rows whose key minus its highest attribute is frequent."""

    def parent(a: int, b: int) -> tuple[int, int]:
        return (a, b & ~(1 << (b.bit_length() - 1))) if b else (a & ~(1 << (a.bit_length() - 1)) if a else 0, 0)

    steps = [(a, b, *parent(a, b)) for a, b in level]
    rows = [(a, b, x, y, cube.codes.node.bits(x), cube.codes.edge.bits(y)) for a, b, x, y in steps]
    table = cube.rows.sparkSession.createDataFrame(rows, "lmask int, wmask int, plmask int, pwmask int, plbits long, pwbits long")
    named = keyed.join(F.broadcast(table), ["lmask", "wmask"]).withColumns({"plkey": F.col("lkey").bitwiseAND(F.col("plbits")), "pwkey": F.col("wkey").bitwiseAND(F.col("pwbits"))})
    alive = found.select(F.col("lmask").alias("plmask"), F.col("lkey").alias("plkey"), F.col("wmask").alias("pwmask"), F.col("wkey").alias("pwkey"))
    return named.join(alive, ["plmask", "plkey", "pwmask", "pwkey"], "left_semi").select(*keyed.columns)


def beta_mask(cube: Cuboid, lmask: Column, lkey: Column, rmask: Column, rkey: Column) -> Column:
    """Homophily attributes that stand on both sides with different values."""
    out = F.lit(0)
    for i in range(len(cube.spec.node_attrs)):
        if cube.spec.homophily_mask >> i & 1:
            bits, one = F.lit(cube.codes.node.field_bits(i)).cast("long"), F.lit(1 << i)
            out = out + F.when((lmask.bitwiseAND(rmask).bitwiseAND(one) != 0) & (lkey.bitwiseAND(bits) != rkey.bitwiseAND(bits)), 1 << i).otherwise(0)
    return out.cast("int")


def homophily_effect(hist: Column, beta: Column) -> Column:
    """Edges of (l, w) whose target agrees with l on all of beta; 0 without a conflict."""
    total = F.aggregate(F.map_entries(hist), F.lit(0).cast("long"), lambda acc, e: acc + F.when(e["key"].bitwiseAND(beta) == beta, e["value"]).otherwise(0))
    return F.when(beta == 0, F.lit(0).cast("long")).otherwise(total)


def is_trivial(cube: Cuboid, lmask: Column, rmask: Column, beta: Column) -> Column:
    """Whether the right side only repeats homophily values of the left."""
    h = F.lit(cube.spec.homophily_mask)
    inside = rmask.bitwiseAND(lmask).bitwiseAND(h) == rmask
    return inside & (beta == 0)


def score_columns(cube: Cuboid, df: DataFrame, metric: Metric) -> DataFrame:
    """df(KEY, supp, supp_lw, hist[, supp_r]) with beta, heff, trivial, conf, nhp and score."""
    out = df.withColumn("beta", beta_mask(cube, F.col("lmask"), F.col("lkey"), F.col("rmask"), F.col("rkey")))
    out = out.withColumn("heff", homophily_effect(F.col("hist"), F.col("beta"))).drop("hist")
    supp, supp_lw = F.col("supp"), F.col("supp_lw")
    trivial = is_trivial(cube, F.col("lmask"), F.col("rmask"), F.col("beta"))
    out = out.withColumns({"trivial": trivial, "conf": conf(supp, supp_lw), "nhp": nhp(supp, supp_lw, F.col("heff"))})
    return out.withColumn("score", metric.score(cube.n_edges))


def right_supports(cube: Cuboid, rmasks: list[int]) -> DataFrame:
    """(rmask, rkey, supp_r) over all edges."""
    rows = cube.rows.groupBy("rcode", "rnn").agg(F.sum("cnt").alias("cnt"))
    spread = rows.select("rcode", "rnn", "cnt", F.explode(mask_rows(rmasks, cube.codes.node.bits)).alias("p")).where(covered(F.col("rnn"), F.col("p.mask")))
    return spread.groupBy(F.col("p.mask").alias("rmask"), F.col("rcode").bitwiseAND(F.col("p.bits")).alias("rkey")).agg(F.sum("cnt").alias("supp_r"))


def spread_left(cube: Cuboid, lw: DataFrame, lw_masks: list[tuple[int, int]]) -> DataFrame:
    """(LEFT, rcode, rnn, cnt): the cuboid under every frequent left pattern."""
    rows = cube.rows.select("lcode", "wcode", "lnn", "wnn", "rcode", "rnn", "cnt")
    return under_left(cube, rows, lw_masks, ["rcode", "rnn"]).join(lw.select(*LEFT), LEFT, "left_semi")


def under_left(cube: Cuboid, rows: DataFrame, lw_masks: list[tuple[int, int]], kept: list[str]) -> DataFrame:
    """rows(lcode, wcode, lnn, wnn, cnt, kept) once for each left pattern that they have."""
    picked = rows.withColumn("p", F.explode(_left_picks(cube, lw_masks))).where(covered(F.col("lnn"), F.col("p.lmask")) & covered(F.col("wnn"), F.col("p.wmask")))
    return picked.select(*_left_keys(), *kept, "cnt")


def mine(
    source: Network | Cuboid,
    min_supp=50,
    threshold: float = 0.5,
    k: int | None = 100,
    dynamic: bool = True,
    metric: Metric | str = NHP,
    lhs_attrs=None,
    edge_attrs=None,
    rhs_attrs=None,
    allow_empty_lhs: bool = True,
    generality: bool = True,
    keep_trivial: bool = False,
    prune: bool = True,
    report: Report | None = None,
    lift_keys: int = LIFT_KEYS,
    local_rows: int = LOCAL_ROWS,
) -> DataFrame:
    """The k best most-general rules: rank, rule, supp, supp_lw, heff, supp_r where needed, conf, nhp, trivial, score.

    dynamic lifts the threshold to the k-th best confirmed rule while searching; the answer is the same. k=None
    returns all. A cuboid of at most local_rows rows is mined by one task, a larger one by waves; the answer is the
    same. A metric that can rise with more right attributes is not pruned by score. prune=False counts by
    support alone.
    """
    cube = source if isinstance(source, Cuboid) else base(source)
    metric = REGISTRY[metric] if isinstance(metric, str) else metric
    asked_report = report
    report = report if report is not None else Report()
    supp = resolve_min_supp(min_supp, cube.n_edges)
    allowed = sides(cube, lhs_attrs, edge_attrs, rhs_attrs)
    spec = cube.spec
    if cube.n_rows <= local_rows and metric.name in local.METRICS:
        bits = [tuple(f.bits(x) for x in f.masks()) for f in (cube.codes.node, cube.codes.edge)]
        search = local.Search(spec, *bits, (allowed.l, allowed.w, allowed.r), supp, threshold, metric.name, prune and metric.prunable, allow_empty_lhs, generality, keep_trivial)
        return rank(decode(cube, _in_one_task(cube, search, asked_report)), k)
    lw = left_patterns(cube, supp, allowed, report)
    if not allow_empty_lhs:
        lw = lw.where(F.col("lmask") != 0)
    lmasks = [a for level in masks_by_size(len(spec.node_attrs), allowed.l) for a in level if a or allow_empty_lhs]
    wmasks = [b for level in masks_by_size(len(spec.edge_attrs), allowed.w) for b in level]
    lw_masks = [(a, b) for a in lmasks for b in wmasks]
    prunable = prune and metric.prunable
    rises = dynamic and prunable and k is not None and generality and not keep_trivial
    wave_of = _Waves(cube, lw, lw_masks, allowed, supp, threshold, metric, prunable, report)
    good = F.col("score") >= threshold
    good = good if keep_trivial else good & ~F.col("trivial")
    found: list[DataFrame] = []
    best: list[float] = []
    bar = threshold
    sizes = [m for m in masks_by_size(len(spec.node_attrs), allowed.r)[1:] if m] if lw_masks else []
    open_keys, combos = None, None
    for at, rmasks in enumerate(sizes):
        wave, combos = wave_of.count(rmasks, open_keys, combos)
        found.append(wave.where(good))
        if at + 1 == len(sizes) or not combos:
            break
        if rises and report.waves[-1]["open"] >= lift_keys:
            # any k rules without a more general one lift the bar
            general = most_general(cube, found[-1].where(F.col("score") >= bar), found[-1])
            best = sorted(best + [r["score"] for r in general.select("score").orderBy(F.desc("score")).limit(k).collect()], reverse=True)[:k]
            bar = max(bar, best[-1]) if len(best) == k else bar
        open_keys = wave_of.extended(wave, rmasks, bar if report.waves[-1]["open"] >= lift_keys else threshold)
    report.threshold = bar
    if generality:
        # rules compare with rules of the same right side only, so with rules of one wave
        found = [most_general(cube, rules.where(F.col("score") >= bar), rules) for rules in found]
    if not found:
        empty = cube.rows.sparkSession.createDataFrame([], "rule string, supp long, supp_lw long, heff long, conf double, nhp double, trivial boolean, score double")
        return rank(empty, k)
    return rank(decode(cube, reduce(DataFrame.unionByName, found)), k)


def _in_one_task(cube: Cuboid, search: local.Search, report: Report | None) -> DataFrame:
    """The rules of a small cuboid; with a report the job runs at once, without one when its rows are asked for."""
    ship_package(cube.rows.sparkSession)
    found = cube.rows.select("lcode", "wcode", "rcode", "lnn", "wnn", "rnn", "mm", "cnt").coalesce(1).mapInPandas(search.run, local.SCHEMA)
    if report is not None:
        seen = Observation()
        found = materialize(found.observe(seen, F.max("counts").alias("counts")), "local")
        report.waves += json.loads(seen.get["counts"])
        report.threshold = search.threshold
    return found.where(F.col("counts").isNull()).drop("counts")


@dataclass
class _Waves:
    """Counts right waves and tells which of their keys go on."""

    cube: Cuboid
    lw: DataFrame
    lw_masks: list[tuple[int, int]]
    allowed: Sides
    supp: int
    threshold: float
    metric: Metric
    prunable: bool
    report: Report

    def _open(self, wave: DataFrame, rmasks: list[int], bar: float) -> Column:
        """Whether a frequent key may be extended."""
        if not self.prunable:
            return F.lit(True)
        above = F.col("score") >= bar
        if not self.metric.uses_homophily:
            return above
        tails = [(a, m) for a in sorted({a for a, _ in self.lw_masks}) for m in rmasks if open_h2(self.cube.spec, a, m, self.allowed.r)]
        if not tails:
            return above
        has_twin = (F.col("lmask") * (1 << len(self.cube.spec.node_attrs)) + F.col("rmask")).isin([(a << len(self.cube.spec.node_attrs)) + m for a, m in tails])
        return above | (F.col("trivial") & has_twin)

    def extended(self, wave: DataFrame, rmasks: list[int], bar: float) -> DataFrame:
        """Keys of wave that go on at this threshold, and of those that go on at the user's the ones which may lead to
        a more general rule of a right side that the former are extended to."""
        keys = wave.where(self._open(wave, rmasks, self.threshold))
        if bar == self.threshold:
            return keys.select(*KEY)
        spec, codes = self.cube.spec, self.cube.codes
        n, m = len(spec.node_attrs), len(spec.edge_attrs)
        size = rmasks[0].bit_count()
        longer = [r for r in range(1 << n) if r & ~self.allowed.r == 0 and r.bit_count() == size + 1]
        if not longer:
            return keys.where(self._open(wave, rmasks, bar)).select(*KEY)
        # the parent of every longer right mask under every left mask, by position
        table = F.expr("array(" + ", ".join(str(right_parent(spec, a, r)) if r in longer else "0" for a in range(1 << n) for r in range(1 << n)) + ")")

        def parent(left: Column, right: Column) -> Column:
            return F.get(table, left * (1 << n) + right)

        higher = keys.where(self._open(wave, rmasks, bar)).select(*KEY)
        children = F.filter(F.expr(f"array({', '.join(map(str, longer))})"), lambda r: parent(F.col("lmask"), r) == F.col("rmask"))
        own = higher.withColumns({"longer": F.explode(children), "olmask": F.col("lmask"), "owmask": F.col("wmask")})
        general = sub_patterns(own, n, m, codes).where((F.col("lmask") != F.col("olmask")) | (F.col("wmask") != F.col("owmask"))).withColumn("pmask", parent(F.col("lmask"), F.col("longer")))
        # what both parents of the longer right side have in common
        bits = F.expr("array(" + ", ".join(f"{codes.node.bits(x)}L" for x in range(1 << n)) + ")")
        needed = general.select(*LEFT, "pmask", F.col("rmask").bitwiseAND(F.col("pmask")).alias("cmask"), F.col("rkey").bitwiseAND(F.get(bits, F.col("pmask"))).alias("ckey")).distinct()
        commons = F.filter(F.sequence(F.lit(0), F.lit((1 << n) - 1)), lambda c: covered(F.col("rmask"), c) & (F.bit_count(c) >= size - 1))
        lower = keys.where(~self._open(wave, rmasks, bar)).select(*KEY).withColumns({"pmask": F.col("rmask"), "cmask": F.explode(commons)})
        lower = lower.withColumn("ckey", F.col("rkey").bitwiseAND(F.get(bits, F.col("cmask"))))
        return higher.unionByName(lower.join(needed, [*LEFT, "pmask", "cmask", "ckey"], "left_semi").select(*KEY).distinct())

    def count(self, rmasks: list[int], open_keys: DataFrame | None, combos: set | None) -> tuple[DataFrame, set]:
        """The frequent keys of a wave with scores, and the (left, edge, right) masks among those that may go on."""
        cube, codes = self.cube, self.cube.codes
        rows = cube.rows.select("lcode", "wcode", "lnn", "wnn", "rcode", "rnn", "cnt")
        steps = None
        if open_keys is not None:
            spec = cube.spec
            # a right mask is reached from the parent that the left mask makes it have
            steps = [(a, b, m, p) for a, b in self.lw_masks for m in rmasks for p in [right_parent(spec, a, m)] if (a, b, p) in combos]
            rmasks = sorted({m for _, _, m, _ in steps})
        if not rmasks:
            return cube.rows.sparkSession.createDataFrame([], self._schema()), set()
        wide = rows.withColumn("q", F.explode(mask_rows(rmasks, codes.node.bits))).where(covered(F.col("rnn"), F.col("q.mask")))
        summed = wide.groupBy("lcode", "wcode", "lnn", "wnn", F.col("q.mask").alias("rmask"), F.col("rcode").bitwiseAND(F.col("q.bits")).alias("rkey")).agg(F.sum("cnt").alias("cnt"))
        if open_keys is None:
            keyed = under_left(cube, summed, self.lw_masks, ["rmask", "rkey"])
        else:
            pick = "array(" + ", ".join(
                f"named_struct('lmask', {a}, 'lbits', {codes.node.bits(a)}L, 'wmask', {b}, 'wbits', {codes.edge.bits(b)}L, 'rmask', {m}, 'pmask', {p}, 'pbits', {codes.node.bits(p)}L)" for a, b, m, p in steps
            ) + ")"
            spread = summed.withColumn("p", F.explode(F.filter(F.expr(pick), lambda x: x["rmask"] == F.col("rmask")))).where(covered(F.col("lnn"), F.col("p.lmask")) & covered(F.col("wnn"), F.col("p.wmask")))
            keyed = spread.select(
                *_left_keys(),
                "rmask",
                "rkey",
                F.col("p.pmask").alias("pmask"),
                F.col("rkey").bitwiseAND(F.col("p.pbits")).alias("pkey"),
                "cnt",
            )
            parents = open_keys.withColumnsRenamed({"rmask": "pmask", "rkey": "pkey"})
            keyed = keyed.join(parents, [*LEFT, "pmask", "pkey"], "left_semi").select(*KEY, "cnt")
        counted = keyed.groupBy(*KEY).agg(F.sum("cnt").alias("supp")).join(self.lw, LEFT)
        if self.metric.needs_r:
            counted = counted.join(right_supports(cube, rmasks), ["rmask", "rkey"])
        scored = score_columns(cube, counted, self.metric)
        frequent = F.col("supp") >= self.supp
        opened = frequent & self._open(scored, rmasks, self.threshold)
        seen = Observation()
        scored = scored.observe(
            seen, F.count(F.lit(1)).alias("examined"), F.count(F.when(F.col("trivial"), 1)).alias("trivial"), F.count(F.when(frequent, 1)).alias("frequent"),
            F.count(F.when(~frequent, 1)).alias("rare"), F.count(F.when(frequent & ~F.col("trivial") & ~(F.col("score") >= self.threshold), 1)).alias("weak"),
            F.count(F.when(opened, 1)).alias("open"), F.collect_set(F.when(opened, F.struct("lmask", "wmask", "rmask"))).alias("combos"),
        )
        wave = materialize(scored.where(frequent), "right")
        counts = ("examined", "trivial", "frequent", "rare", "weak", "open")
        self.report.waves.append({"wave": f"right{rmasks[0].bit_count()}", **_observed(seen, counts)})
        return wave, {(c["lmask"], c["wmask"], c["rmask"]) for c in seen.get["combos"]}

    def _schema(self) -> str:
        supp_r = ", supp_r long" if self.metric.needs_r else ""
        return f"lmask int, lkey long, wmask int, wkey long, rmask int, rkey long, supp long, supp_lw long{supp_r}, beta int, heff long, trivial boolean, conf double, nhp double, score double"


def sub_patterns(left: DataFrame, n: int, m: int, codes) -> DataFrame:
    """Every (l, w) that is as general as one of left or more general, with left's other columns."""

    def subs(size: int, bits, of: str) -> Column:
        every = F.expr("array(" + ", ".join(f"named_struct('mask', {x}, 'bits', {bits(x)}L)" for x in range(1 << size)) + ")")
        return F.explode(F.filter(every, lambda s: covered(F.col(of), s["mask"])))

    spread = left.withColumn("sl", subs(n, codes.node.bits, "lmask")).withColumn("sw", subs(m, codes.edge.bits, "wmask"))
    kept = [c for c in left.columns if c not in LEFT]
    return spread.select(
        F.col("sl.mask").alias("lmask"), F.col("lkey").bitwiseAND(F.col("sl.bits")).alias("lkey"), F.col("sw.mask").alias("wmask"), F.col("wkey").bitwiseAND(F.col("sw.bits")).alias("wkey"), *kept
    )


def most_general(cube: Cuboid, rules: DataFrame, among: DataFrame | None = None) -> DataFrame:
    """rules without those that have a more general rule among the others (by default among themselves)."""
    own = rules.select(*LEFT, "rmask", "rkey", *[F.col(c).alias(f"o{c}") for c in LEFT])
    subs = sub_patterns(own, len(cube.spec.node_attrs), len(cube.spec.edge_attrs), cube.codes).where((F.col("lmask") != F.col("olmask")) | (F.col("wmask") != F.col("owmask")))
    general = subs.join((rules if among is None else among).select(*KEY), KEY, "left_semi")
    lost = general.select(*[F.col(f"o{c}").alias(c) for c in LEFT], "rmask", "rkey").distinct()
    return rules.join(lost, KEY, "left_anti")


def decode(cube: Cuboid, rules: DataFrame) -> DataFrame:
    return cube.codes.with_rule(rules)


RESULT = ["rule", "supp", "supp_lw", "heff", "conf", "nhp", "trivial", "score"]


def rank(rules: DataFrame, k: int | None) -> DataFrame:
    """Ranked by score, then support, then text; with k only the k best."""
    from pyspark.sql import Window

    order = [F.desc("score"), F.desc("supp"), F.asc("rule")]
    columns = [c for c in (*RESULT, "supp_r") if c in rules.columns]
    if k is not None:
        top = rules.select(*columns).orderBy(*order).limit(k)
        return top.withColumn("rank", F.row_number().over(Window.orderBy(*order))).select("rank", *columns)
    return rules.select(*columns)
