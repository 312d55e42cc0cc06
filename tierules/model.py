"""Networks with attributes on nodes and edges, and rules about who links to whom."""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame


class TieSpecError(ValueError):
    """A network, a rule or a threshold is not well formed."""


@dataclass(frozen=True)
class NetworkSpec:
    """Attribute names of a network, and which node attributes are subject to homophily."""

    node_attrs: tuple[str, ...]
    edge_attrs: tuple[str, ...] = ()
    homophily: frozenset[str] = frozenset()

    def __post_init__(self):
        if len(set(self.node_attrs)) != len(self.node_attrs) or len(set(self.edge_attrs)) != len(self.edge_attrs):
            raise TieSpecError("attribute names repeat")
        if not self.homophily <= set(self.node_attrs):
            raise TieSpecError("homophily attributes must be node attributes")

    @property
    def homophily_mask(self) -> int:
        return self.mask(self.homophily)

    def mask(self, attrs) -> int:
        """Bit mask of node attributes."""
        unknown = set(attrs) - set(self.node_attrs)
        if unknown:
            raise TieSpecError(f"unknown node attributes: {sorted(unknown)}")
        return sum(1 << self.node_attrs.index(a) for a in set(attrs))

    def edge_mask(self, attrs) -> int:
        unknown = set(attrs) - set(self.edge_attrs)
        if unknown:
            raise TieSpecError(f"unknown edge attributes: {sorted(unknown)}")
        return sum(1 << self.edge_attrs.index(a) for a in set(attrs))

    def first(self, n: int) -> NetworkSpec:
        kept = self.node_attrs[:n]
        return replace(self, node_attrs=kept, homophily=self.homophily & set(kept))

    def without_homophily(self) -> NetworkSpec:
        return replace(self, homophily=frozenset())


@dataclass(frozen=True)
class Network:
    """nodes(node_id, attributes...) and directed edges(src, dst, attributes...), both DataFrames."""

    nodes: DataFrame
    edges: DataFrame
    spec: NetworkSpec

    def with_spec(self, spec: NetworkSpec) -> Network:
        return replace(self, spec=spec)

    def select(self, node_attrs, edge_attrs=(), homophily=None) -> Network:
        """The same network with fewer attributes."""
        kept = tuple(node_attrs)
        h = self.spec.homophily & set(kept) if homophily is None else frozenset(homophily)
        return replace(self, spec=NetworkSpec(kept, tuple(edge_attrs), h))

    def without_homophily(self) -> Network:
        return replace(self, spec=self.spec.without_homophily())

    def largest(self, n: int) -> Network:
        """The n node attributes with most values, in their old order; ties go to the earlier attribute."""
        from pyspark.sql import functions as F

        sizes = self.nodes.agg(*[F.count_distinct(a).alias(a) for a in self.spec.node_attrs]).first().asDict()
        kept = sorted(self.spec.node_attrs, key=lambda a: (-sizes[a], self.spec.node_attrs.index(a)))[:n]
        return self.select([a for a in self.spec.node_attrs if a in kept], self.spec.edge_attrs)


_PAIR = re.compile(r"\s*([^:,()\[\]]+?)\s*:\s*(.*?)\s*$")


@dataclass(frozen=True)
class TieRule:
    """(l) -[w]-> (r): sources like l, over edges like w, go to targets like r."""

    lhs: dict[str, str] = field(default_factory=dict)
    edge: dict[str, str] = field(default_factory=dict)
    rhs: dict[str, str] = field(default_factory=dict)

    def __post_init__(self):
        if not self.rhs:
            raise TieSpecError("the right side of a rule must not be empty")

    def __hash__(self):
        return hash(self.text)

    @property
    def text(self) -> str:
        def side(d):
            return ", ".join(f"{a}:{v}" for a, v in sorted(d.items()))

        arrow = f"-[{side(self.edge)}]->" if self.edge else "->"
        return f"({side(self.lhs)}) {arrow} ({side(self.rhs)})"

    @classmethod
    def parse(cls, text: str) -> TieRule:
        m = re.fullmatch(r"\s*\((.*?)\)\s*(?:-\[(.*?)\])?->\s*\((.*)\)\s*", text)
        if not m:
            raise TieSpecError(f"not a rule: {text!r}")

        def side(s: str | None) -> dict[str, str]:
            out: dict[str, str] = {}
            for part in s.split(",") if s and s.strip() else []:
                p = _PAIR.match(part)
                if not p or p[1] in out:
                    raise TieSpecError(f"not a descriptor: {part!r}")
                out[p[1]] = p[2]
            return out

        return cls(side(m[1]), side(m[2]), side(m[3]))

    def generalises(self, other: TieRule) -> bool:
        """Whether self has the same right side and a smaller or equal left side and edge descriptor."""
        return self.rhs == other.rhs and self.lhs.items() <= other.lhs.items() and self.edge.items() <= other.edge.items()

    def beta(self, homophily) -> tuple[str, ...]:
        return tuple(sorted(a for a in self.rhs if a in homophily and a in self.lhs and self.lhs[a] != self.rhs[a]))

    def trivial(self, homophily) -> bool:
        return all(a in homophily and self.lhs.get(a) == v for a, v in self.rhs.items())


def resolve_min_supp(min_supp, n_edges: int) -> int:
    """An absolute support; a fraction below 1 is taken of n_edges, rounded half up, 1 at least."""
    if isinstance(min_supp, bool) or min_supp < 0:
        raise TieSpecError("min_supp must not be negative")
    if isinstance(min_supp, float) and min_supp < 1:
        return max(1, int(min_supp * n_edges + 0.5))
    return max(1, int(min_supp))
