"""Orders over attribute sets: which set a rule's search path comes from, and in which order sets are visited.

Right-hand attributes are added with those first whose homophily twin stands on the left already (H2), then other
homophily attributes (H1), then the rest (NH). Along that order the preference of non-trivial rules never rises.
"""

from __future__ import annotations

from collections.abc import Iterator

from tierules.model import NetworkSpec


def static_order(spec: NetworkSpec, by_domain: dict[str, int] | None = None) -> list[tuple[str, str]]:
    """(side, attribute) in the static order: right NH, right H, edge, left NH, left H; last ones are added first.

    by_domain (attribute: number of values) orders attributes of a class by domain, smallest first.
    """
    def ranked(attrs):
        return sorted(attrs, key=lambda a: (by_domain or {}).get(a, 0))

    nh = ranked([a for a in spec.node_attrs if a not in spec.homophily])
    h = ranked([a for a in spec.node_attrs if a in spec.homophily])
    return [("r", a) for a in nh + h] + [("w", a) for a in ranked(spec.edge_attrs)] + [("l", a) for a in nh + h]


def right_positions(spec: NetworkSpec, left: set[str], dynamic: bool = True, by_domain: dict[str, int] | None = None) -> list[str]:
    """Right attributes by position in the tail: NH, H1, H2; without `dynamic` as in the static order."""
    order = [a for side, a in static_order(spec, by_domain) if side == "r"]
    if not dynamic:
        return order
    nh = [a for a in order if a not in spec.homophily]
    h = [a for a in order if a in spec.homophily]
    return nh + [a for a in h if a not in left] + [a for a in h if a in left]


def walk(spec: NetworkSpec, dynamic: bool = True, by_domain: dict[str, int] | None = None) -> Iterator[tuple[int, tuple[tuple[str, str], ...]]]:
    """(visit number, path) of every attribute set once, subsets before supersets.

    The visit number reads the set as a binary number over tail positions; the path lists attributes as added.
    """
    order = static_order(spec, by_domain)
    n = len(spec.node_attrs)
    outer = [x for x in order if x[0] != "r"]
    for high in range(1 << len(outer)):
        stem = [outer[k] for k in reversed(range(len(outer))) if high >> k & 1]
        tail = right_positions(spec, {a for side, a in stem if side == "l"}, dynamic, by_domain)
        for low in range(1 << n):
            if high or low:
                yield (high << n) | low, tuple(stem + [("r", tail[k]) for k in reversed(range(n)) if low >> k & 1])


def visit_number(spec: NetworkSpec, left, edge, right, dynamic: bool = True) -> int:
    order = [x for x in static_order(spec) if x[0] != "r"]
    tail = right_positions(spec, set(left), dynamic)
    n = len(spec.node_attrs)
    high = sum(1 << k for k, (side, a) in enumerate(order) if (side == "l" and a in left) or (side == "w" and a in edge))
    return (high << n) | sum(1 << k for k, a in enumerate(tail) if a in right)


def walk_dfs(spec: NetworkSpec) -> Iterator[tuple[tuple[str, str], ...]]:
    """Plain depth-first order (supersets before later subsets), for comparison."""
    order = static_order(spec)

    def go(path, at):
        for k in range(at, len(order)):
            yield (*path, order[k])
            yield from go((*path, order[k]), k + 1)

    yield from go((), 0)


def walk_bfs(spec: NetworkSpec) -> Iterator[tuple[tuple[str, str], ...]]:
    """Breadth-first order by size, for comparison and for planning waves."""
    from itertools import combinations

    order = static_order(spec)
    for size in range(1, len(order) + 1):
        yield from combinations(order, size)


def right_parent(spec: NetworkSpec, lmask: int, rmask: int, dynamic: bool = True) -> int:
    """The right mask that the search extends to reach rmask: without the attribute that was added last."""
    left = {a for i, a in enumerate(spec.node_attrs) if lmask >> i & 1}
    last = next(a for a in right_positions(spec, left, dynamic) if rmask >> spec.node_attrs.index(a) & 1)
    return rmask & ~(1 << spec.node_attrs.index(last))


def open_h2(spec: NetworkSpec, lmask: int, rmask: int, allowed: int) -> bool:
    """Whether the tail of (l, r) still holds an H2 attribute: one not in r that comes after all of r's in path order."""
    left = {a for i, a in enumerate(spec.node_attrs) if lmask >> i & 1}
    tail = right_positions(spec, left)
    taken = [k for k, a in enumerate(tail) if rmask >> spec.node_attrs.index(a) & 1]
    lowest = min(taken, default=len(tail))
    return any(tail[k] in spec.homophily and tail[k] in left and allowed >> spec.node_attrs.index(tail[k]) & 1 for k in range(lowest))


def masks_by_size(n: int, allowed: int) -> list[list[int]]:
    """All sub-masks of allowed by number of bits."""
    out: list[list[int]] = [[] for _ in range(n + 1)]
    for m in range(1 << n):
        if m & ~allowed == 0:
            out[m.bit_count()].append(m)
    return out
