import pytest

from tierules.model import NetworkSpec, TieRule, TieSpecError, resolve_min_supp
from tierules.plans import lattice


def test_rule_text_round_trip():
    r = TieRule({"B": "y", "A": "x"}, {"W": "z"}, {"C": "v"})
    assert r.text == "(A:x, B:y) -[W:z]-> (C:v)"
    assert TieRule.parse(r.text) == r
    assert TieRule.parse("() -> (C:v)").lhs == {}
    for bad in ("A -> B", "(A:x) -> ()", "(A) -> (B:1)", "(A:x, A:y) -> (B:1)"):
        with pytest.raises(TieSpecError):
            TieRule.parse(bad)


def test_generality_and_triviality():
    g, s = TieRule.parse("(A:x) -> (C:v)"), TieRule.parse("(A:x, B:y) -[W:z]-> (C:v)")
    assert g.generalises(s) and not s.generalises(g)
    assert TieRule.parse("(E:1, S:2) -> (E:1)").trivial({"E"})
    assert not TieRule.parse("(E:1, S:2) -> (E:1, S:2)").trivial({"E"})
    assert TieRule.parse("(E:1, S:2) -> (E:2, S:3)").beta({"E"}) == ("E",)


def test_min_supp():
    assert resolve_min_supp(0.001, 21_078_140) == 21_078 and resolve_min_supp(0.001, 66_832) == 67 and resolve_min_supp(50, 10) == 50 and resolve_min_supp(0.001, 3) == 1


def test_golden_walk():
    spec = NetworkSpec(("B", "A"), ("W",), frozenset({"A", "B"}))
    golden = (
        "Br Ar ArBr W WBr WAr WArBr Bl BlAr BlBr BlBrAr BlW BlWAr BlWBr BlWBrAr Al AlBr AlAr AlArBr AlW AlWBr AlWAr AlWArBr "
        "AlBl AlBlBr AlBlAr AlBlArBr AlBlW AlBlWBr AlBlWAr AlBlWArBr"
    ).split()
    walked = list(lattice.walk(spec))
    assert ["".join(a if side == "w" else a + side for side, a in path) for _, path in walked] == golden
    assert [n for n, _ in walked] == list(range(1, 32))
    for n, path in walked:
        left, edge, right = ([a for side, a in path if side == s] for s in "lwr")
        assert lattice.visit_number(spec, left, edge, right) == n


@pytest.mark.parametrize("dynamic", [True, False])
def test_walk_is_subset_first(dynamic):
    spec = NetworkSpec(("A", "B", "C"), ("W",), frozenset({"A", "C"}))
    seen: list[frozenset] = []
    for _, path in lattice.walk(spec, dynamic):
        here = frozenset(path)
        assert not any(here < s for s in seen)
        seen.append(here)
    assert len(set(seen)) == len(seen) == 2**7 - 1
    assert {frozenset(p) for p in lattice.walk_dfs(spec)} == {frozenset(p) for p in lattice.walk_bfs(spec)} == set(seen)
