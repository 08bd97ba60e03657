"""Relationships between main entities: simple directed paths of the collection graph, and collections promoted to entities."""

from __future__ import annotations

from dataclasses import dataclass

from .lift import CollectionGraph


@dataclass(frozen=True)
class Relation:
    src: str
    dst: str
    inner: tuple[str, ...]

    @property
    def label(self) -> str:
        return ".".join(map(display, self.inner))


def display(c: str) -> str:
    """A link's own name, without the collection it comes from."""
    return c.rsplit("@", 1)[-1].rsplit(".", 1)[-1]


def paths(cg: CollectionGraph, roots: list[str], max_len: int = 12, max_paths: int = 1000, include_self: bool = True) -> tuple[list[Relation], bool]:
    """All relations, and whether a bound cut any off. A path ends at the first root it meets; one back to its start is a relation of its own if include_self."""
    ends = set(roots)
    # collections from which a root can be reached without passing through one
    near, todo = set(), [p for r in ends for p in cg.parents(r)]
    while todo:
        c = todo.pop()
        if c not in near and c not in ends:
            near.add(c)
            todo += cg.parents(c)
    out: list[Relation] = []
    cut = False
    for r in roots:
        stack = [(d, (d,)) if d not in ends else (d, ()) for d in reversed(cg.children(r)) if d in near or d in ends]
        while stack:
            c, inner = stack.pop()
            if c in ends:
                if c != r or include_self and inner:
                    out.append(Relation(r, c, inner))
                    if len(out) >= max_paths:
                        return sorted(out, key=lambda x: (x.src, x.dst, x.inner)), True
                continue
            if len(inner) >= max_len:
                cut = True
                continue
            for d in reversed(cg.children(c)):
                if d in ends:
                    stack.append((d, inner))
                elif d in near and d not in inner:
                    stack.append((d, (*inner, d)))
    return sorted(out, key=lambda x: (x.src, x.dst, x.inner)), cut


def promoted(cg: CollectionGraph, relations: list[Relation], roots: list[str], min_paths: int = 2) -> list[str]:
    """Eligible collections, not roots and no links, that min_paths relations or more pass through."""
    count: dict[str, int] = {}
    for r in relations:
        for c in set(r.inner):
            count[c] = count.get(c, 0) + 1
    return sorted(c for c, n in count.items() if n >= min_paths and c not in roots and cg.role[c] == "object" and cg.eligible(c))


def recut(cg: CollectionGraph, roots: list[str], more: list[str], **how) -> tuple[list[Relation], bool]:
    """Relations with the promoted collections as roots too."""
    return paths(cg, [*roots, *more], **how)
