"""Boundaries: which collections belong to a root. Each returns the collections and the collection edges that lead to them."""

from __future__ import annotations

from collections.abc import Callable, Iterable

from .lift import CollectionGraph
from .score import reach

Boundary = tuple[set[str], set[tuple[str, str]]]


def _grow(cg: CollectionGraph, root: str, may: Callable[[str, str], bool], barred: Iterable[str] = ()) -> Boundary:
    found, used, todo, barred = {root}, set(), [root], set(barred) - {root}
    while todo:
        c = todo.pop()
        for d in cg.children(c):
            if d not in barred and may(c, d):
                used.add((c, d))
                if d not in found:
                    found.add(d)
                    todo.append(d)
    return found, used


def desc(cg: CollectionGraph, root: str, k: int) -> Boundary:
    """All within distance k."""
    found = reach(cg, root, k) | {root}
    return found, {(s, d) for s, d in cg.edges if s in found and d in found}


def leaf(cg: CollectionGraph, root: str, k: int) -> Boundary:
    """The root and the leaves within distance k."""
    found = reach(cg, root, k)
    return {root} | {c for c in found if cg.is_leaf(c)}, {(s, d) for s, d in cg.edges if s in found | {root} and d in found}


def dag(cg: CollectionGraph, root: str) -> Boundary:
    """Whatever passes weight to the root: reached outside cycles, and leading to a leaf with weight."""
    found, used = _grow(cg, root, lambda s, d: not cg.edges[s, d].in_cycle)
    gives = {c for c in found if cg.is_leaf(c) and cg.own_weight[c]}
    todo = list(gives)
    while todo:
        d = todo.pop()
        for s in cg.parents(d):
            if (s, d) in used and s not in gives:
                gives.add(s)
                todo.append(s)
    return gives | {root}, {(s, d) for s, d in used if d in gives}


def flood(cg: CollectionGraph, root: str, f_min: float = 0.5, acyclic: bool = False, barred: Iterable[str] = ()) -> Boundary:
    """Along edges that are at-most-one or strong; acyclic: only those outside cycles. Earlier roots and emptied collections are not entered."""
    ok = lambda s, d: bool(cg.edges[s, d].n_edges) and (cg.at_most_one(s, d) or cg.transfer(s, d) >= f_min) and not (acyclic and cg.edges[s, d].in_cycle)
    return _grow(cg, root, ok, {*barred, *(c for c, n in cg.size.items() if not n)})


def overlaps(boundaries: dict[str, set[str]]) -> dict[str, list[str]]:
    """Collections of more than one root's boundary, with those roots."""
    out: dict[str, list[str]] = {}
    for root in sorted(boundaries):
        for c in boundaries[root]:
            out.setdefault(c, []).append(root)
    return {c: r for c, r in sorted(out.items()) if len(r) > 1}


BOUNDERS = {
    "1-desc": lambda cg, r, b: desc(cg, r, 1), "2-desc": lambda cg, r, b: desc(cg, r, 2), "3-desc": lambda cg, r, b: desc(cg, r, 3),
    "1-leaf": lambda cg, r, b: leaf(cg, r, 1), "2-leaf": lambda cg, r, b: leaf(cg, r, 2), "3-leaf": lambda cg, r, b: leaf(cg, r, 3),
    "dag": lambda cg, r, b: dag(cg, r), "flood": lambda cg, r, b: flood(cg, r, barred=b), "acyclic-flood": lambda cg, r, b: flood(cg, r, acyclic=True, barred=b),
}
#: The compared pairs of score and boundary, and how the graph is updated between elections.
PAIRS = {f"{k}-{x}": (f"{k}-{x}", f"{k}-{x}", "bar") for x in ("desc", "leaf") for k in (1, 2, 3)} | {
    "dag": ("dag", "dag", "mask"),
    "pagerank+flood": ("pagerank", "flood", "mask"), "pagerank+acyclic": ("pagerank", "acyclic-flood", "mask"),
    "data+flood": ("data-pagerank", "flood", "mask"), "data+acyclic": ("data-pagerank", "acyclic-flood", "mask"),
}
