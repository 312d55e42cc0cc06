"""The miner against the definition, counted in plain Python."""

import itertools
import random

import pytest

import toy
from tierules import baselines, explore, layout
from tierules.cuboid import base
from tierules.model import Network, NetworkSpec, TieRule
from tierules.plans.mine import Report, mine


def graph(seed, n_edges=40, nulls=False):
    """Two node attributes and one edge attribute; targets often copy their source's values."""
    rng = random.Random(seed)
    rows = []
    for _ in range(n_edges):
        a, b = rng.choice("123"), rng.choice("12")
        c, d = (a if rng.random() < 0.45 else rng.choice("123")), (b if rng.random() < 0.45 else rng.choice("12"))
        if nulls and rng.random() < 0.2:
            b = None
        if nulls and rng.random() < 0.2:
            c = None
        rows.append((a, b, rng.choice("xy"), c, d))
    return rows


def as_network(spark, rows, homophily):
    nodes = [(2 * i, r[0], r[1]) for i, r in enumerate(rows)] + [(2 * i + 1, r[3], r[4]) for i, r in enumerate(rows)]
    edges = [(2 * i, 2 * i + 1, r[2]) for i, r in enumerate(rows)]
    return Network(spark.createDataFrame(nodes, "node_id long, A string, B string"), spark.createDataFrame(edges, "src long, dst long, W string"), NetworkSpec(("A", "B"), ("W",), frozenset(homophily)))


def definition(rows, homophily, min_supp, threshold, k, allow_empty_lhs=True):
    def subsets(d):
        d = [(x, v) for x, v in d.items() if v is not None]
        return [dict(c) for n in range(len(d) + 1) for c in itertools.combinations(d, n)]

    counts = {}
    for a, b, w, c, d in rows:
        for left, edge, right in itertools.product(subsets({"A": a, "B": b}), subsets({"W": w}), subsets({"A": c, "B": d})):
            key = tuple(tuple(sorted(s.items())) for s in (left, edge, right))
            counts[key] = counts.get(key, 0) + 1
    good = {}
    for (left, edge, right), supp in counts.items():
        if not right or supp < min_supp or (not left and not allow_empty_lhs):
            continue
        rule = TieRule(dict(left), dict(edge), dict(right))
        beta = rule.beta(homophily)
        heff = counts.get((left, edge, tuple(sorted((x, rule.lhs[x]) for x in beta))), 0) if beta else 0
        nhp = supp / (counts[(left, edge, ())] - heff)
        if nhp >= threshold and not rule.trivial(homophily):
            good[rule] = (nhp, supp, counts[(left, edge, ())], heff)
    kept = [(r, *v) for r, v in good.items() if not any(o is not r and o != r and o.generalises(r) for o in good)]
    return [(r.text, s, lw, h, n) for r, n, s, lw, h in sorted(kept, key=lambda x: (-x[1], -x[2], x[0].text))][:k]


def result(df):
    return [(r["rule"], r["supp"], r["supp_lw"], r["heff"], r["nhp"]) for r in df.orderBy("rank").collect()]


@pytest.mark.parametrize("seed,homophily,nulls", [(1, "AB", False), (2, "AB", True), (3, "A", False), (4, "", False), (117, "AB", False)])
def test_miner_equals_definition(spark, seed, homophily, nulls):
    rows = graph(seed, nulls=nulls)
    cube = base(as_network(spark, rows, homophily))
    want = definition(rows, set(homophily), 2, 0.5, 3)
    for how in ({"lift_keys": 0, "local_rows": 0}, {"local_rows": 0}, {"dynamic": False, "local_rows": 0}, {}):
        assert result(mine(cube, 2, 0.5, 3, **how)) == want
    assert result(mine(cube, 2, 0.5, 3, allow_empty_lhs=False)) == definition(rows, set(homophily), 2, 0.5, 3, False)


def test_baselines_agree(spark):
    rows = graph(8)
    cube = base(as_network(spark, rows, "AB"))
    want = definition(rows, {"A", "B"}, 2, 0.5, 5)
    for f in (baselines.by_definition, baselines.wide_iceberg, baselines.split_iceberg, baselines.frequent_sets, baselines.subtree):
        assert result(f(cube, 2, 0.5, 5)) == want, f.__name__


def test_pruning_examines_less(spark):
    cube = base(as_network(spark, graph(5, 120), "AB"))
    rising, fixed, wide = Report(), Report(), Report()
    mine(cube, 3, 0.5, 2, report=rising, lift_keys=0, local_rows=0).collect()
    mine(cube, 3, 0.5, 2, dynamic=False, report=fixed, local_rows=0).collect()
    baselines.wide_iceberg(cube, 3, 0.5, 2, report=wide).collect()
    assert rising.examined <= fixed.examined <= wide.examined
    assert rising.threshold >= fixed.threshold == 0.5


@pytest.mark.parametrize("seed", range(4))
def test_rising_threshold_loses_nothing(spark, seed):
    rng = random.Random(100 + seed)
    domains = ("123", "12", "1234")
    rows = []
    for _ in range(300):
        left = [rng.choice(d) for d in domains]
        rows.append((*left, rng.choice("xy"), *[v if rng.random() < 0.3 else rng.choice(d) for v, d in zip(left, domains)]))
    nodes = spark.createDataFrame([(2 * i, *r[:3]) for i, r in enumerate(rows)] + [(2 * i + 1, *r[4:]) for i, r in enumerate(rows)], "node_id long, A string, B string, C string")
    edges = spark.createDataFrame([(2 * i, 2 * i + 1, r[3]) for i, r in enumerate(rows)], "src long, dst long, W string")
    cube = base(Network(nodes, edges, NetworkSpec(("A", "B", "C"), ("W",), frozenset("ABC"[: seed % 4]))))
    for threshold, k in ((0.2, 5), (0.35, 12)):
        rising, fixed, alone = Report(), Report(), Report()
        want = result(mine(cube, 4, threshold, k, dynamic=False, report=fixed, local_rows=0))
        assert result(mine(cube, 4, threshold, k, report=rising, lift_keys=0, local_rows=0)) == want
        assert result(mine(cube, 4, threshold, k, report=alone)) == want
        assert (alone.examined, alone.trivial_examined, alone.stopped()) == (fixed.examined, fixed.trivial_examined, fixed.stopped())
        assert rising.examined <= fixed.examined and rising.threshold >= threshold
        assert rising.stopped().keys() == {"rare", "weak"} and rising.fringe > 0


def test_toy_counts(spark):
    single = toy.network(spark, mirrored=False)
    both = toy.network(spark)
    cube = base(both)
    rows = {r["rule"]: r for r in explore.probe(cube, ["(SEX:M) -> (SEX:F, RACE:Asian)", "(SEX:F, EDU:Grad) -> (SEX:M, EDU:Grad)", "(SEX:F, EDU:Grad) -> (SEX:M, EDU:College)", "(SEX:M, RACE:Asian) -> (SEX:F, RACE:Asian)"], n_links=single.edges.count()).collect()}
    one = rows["(SEX:M) -> (RACE:Asian, SEX:F)"]
    assert (one["supp"], one["supp_lw"], one["conf"], one["rel_supp"]) == (7, 14, 0.5, 7 / 15)
    assert rows["(EDU:Grad, SEX:F) -> (EDU:Grad, SEX:M)"]["supp"] == 4
    four = rows["(EDU:Grad, SEX:F) -> (EDU:College, SEX:M)"]
    assert (four["supp"], four["supp_lw"], four["heff"], four["conf"], four["nhp"]) == (2, 6, 4, 2 / 6, 1.0)
    assert rows["(RACE:Asian, SEX:M) -> (RACE:Asian, SEX:F)"]["supp"] == 0


@pytest.mark.parametrize("supp,supp_lw,denominator,nhp", [(98, 1404, 137, 0.715), (272, 2345, 493, 0.552), (649_723, 2_102_663, 934_853, 0.695)])
def test_published_arithmetic(supp, supp_lw, denominator, nhp):
    assert supp / (supp_lw - (supp_lw - denominator)) == pytest.approx(nhp, abs=5e-3)


def test_layout(spark):
    net = toy.network(spark)
    parts = layout.split(net, 3)
    spans = sorted((r["start"], r["out_degree"]) for r in parts.source_side.collect())
    at = 0
    for start, degree in spans:
        assert start == at
        at += degree
    assert at == net.edges.count() == parts.edge_list.count()
    some = net.nodes.where("node_id in (1, 9)")
    assert {r["src"] for r in layout.edges_of(parts, some).collect()} == {1, 9}


def test_empty_network(spark):
    net = as_network(spark, graph(1, 2), "AB")
    empty = Network(net.nodes, net.edges.limit(0), net.spec)
    assert mine(empty, 1, 0.1, 5).collect() == []
