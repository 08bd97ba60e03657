"""Scores of collections. Each takes a collection graph and returns {collection: score}."""

from __future__ import annotations

import numpy as np

from .lift import CollectionGraph


def roots(cg: CollectionGraph) -> dict[str, float]:
    """1 for collections that no edge enters."""
    return {c: float(not cg.parents(c)) for c in cg.size}


def by_size(cg: CollectionGraph) -> dict[str, float]:
    return {c: float(n) for c, n in cg.size.items()}


def reach(cg: CollectionGraph, c: str, k: int) -> set[str]:
    """Collections at a distance of 1 to k; c itself only over a cycle."""
    found: set[str] = set()
    ring = {c}
    for _ in range(k):
        ring = {d for x in ring for d in cg.children(x)} - found
        found |= ring
    return found


def k_desc(cg: CollectionGraph, k: int) -> dict[str, float]:
    return {c: float(len(reach(cg, c, k))) for c in cg.size}


def k_leaf(cg: CollectionGraph, k: int) -> dict[str, float]:
    return {c: float(sum(cg.is_leaf(d) for d in reach(cg, c, k))) for c in cg.size}


def dag_weight(cg: CollectionGraph) -> dict[str, float]:
    """Leaf weights passed up over edges outside cycles, each edge taking its transfer factor: one value for each collection, as path products factor."""
    weight: dict[str, float] = {}
    for start in sorted(cg.size):
        stack = [start]
        while stack:
            c = stack[-1]
            kids = [d for d in cg.children(c) if not cg.edges[c, d].in_cycle]
            todo = [d for d in kids if d not in weight]
            if c in weight or not todo:
                stack.pop()
                if c not in weight:
                    weight[c] = float(cg.own_weight[c]) if cg.is_leaf(c) else sum(cg.transfer(c, d) * weight[d] for d in kids)
            else:
                stack += todo
    return weight


def _rank(names: list[str], links: list[tuple[int, int, float]], give: np.ndarray, damping: float, tol: float, most: int) -> dict[str, float]:
    """links (from, to, share); what has none gives to all by the shares of `give`. Work and memory are those of the links."""
    n = len(names)
    src, dst = (np.array([x[i] for x in links], np.int64) for i in (0, 1))
    share = np.array([x[2] for x in links], float)
    loose = np.bincount(src, minlength=n) == 0
    x = np.full(n, 1 / n) if n else np.empty(0)
    for _ in range(most if n else 0):
        new = (1 - damping) / n + damping * (np.bincount(dst, x[src] * share, n) + x[loose].sum() * give)
        done = np.abs(new - x).sum() < tol
        x = new
        if done:
            break
    return dict(zip(names, x.tolist()))


def pagerank(cg: CollectionGraph, damping: float = 0.85, tol: float = 1e-12, most: int = 500) -> dict[str, float]:
    """Over inverted edges, an even share to each parent; a collection without parents gives to all evenly."""
    names = sorted(cg.size)
    at = {c: i for i, c in enumerate(names)}
    links = [(at[c], at[p], 1 / len(cg.parents(c))) for c in names for p in cg.parents(c)]
    return _rank(names, links, np.full(len(names), 1 / max(len(names), 1)), damping, tol, most)


def data_pagerank(cg: CollectionGraph, damping: float = 0.85, tol: float = 1e-12, most: int = 500, weights: str = "edges") -> dict[str, float]:
    """As pagerank, but shares by the number of data edges (or, for comparison, of distinct target nodes); a collection without parents gives to each by its number of nodes."""
    names = sorted(c for c, n in cg.size.items() if n)
    at = {c: i for i, c in enumerate(names)}
    size = np.array([cg.size[c] for c in names], float)
    links = []
    for c in names:
        up = {p: (cg.edges[p, c].n_edges if weights == "edges" else cg.edges[p, c].n_dst) for p in cg.parents(c) if p in at}
        total = sum(up.values())
        links += [(at[c], at[p], w / total) for p, w in up.items() if total]
    out = _rank(names, links, size / max(size.sum(), 1), damping, tol, most)
    return {c: out.get(c, 0.0) for c in cg.size}


SCORERS = {
    "1-desc": lambda cg: k_desc(cg, 1), "2-desc": lambda cg: k_desc(cg, 2), "3-desc": lambda cg: k_desc(cg, 3),
    "1-leaf": lambda cg: k_leaf(cg, 1), "2-leaf": lambda cg: k_leaf(cg, 2), "3-leaf": lambda cg: k_leaf(cg, 3),
    "dag": dag_weight, "pagerank": pagerank, "data-pagerank": data_pagerank,
    "node-pagerank": lambda cg: data_pagerank(cg, weights="nodes"), "size": by_size, "roots": roots,
}
