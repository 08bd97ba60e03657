"""Which way an abstraction is computed, and why; `explain` tells before anything runs."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..graph import Graph
from ..operators import elect, lift, partition
from ..sources.tables import Schema, from_tables


@dataclass
class Plan:
    statistics: str
    update: str
    notes: list[str]

    def explain(self) -> str:
        return "\n".join([f"statistics: {self.statistics}", f"update: {self.update}", *self.notes])


def plan(source, pair: str = "data+acyclic", e_max: int = 5) -> Plan:
    """For a Schema, statistics come from column aggregates; else from the node and edge tables."""
    columns = isinstance(source, Schema)
    masked = elect.PAIRS[pair][2] == "mask"
    notes = ["collection graph: driver, behind a bound on the number of collections"]
    if masked:
        notes.append(f"masking: at most {e_max - 1} rounds, a join of the frontier with the edges for each level, tables written once a round")
    if columns and not (masked and e_max > 1):
        notes.append("no node or edge table is made")
    return Plan("column aggregates" if columns else "grouped edges", elect.PAIRS[pair][2], notes)


def abstraction(source: Schema | tuple[Graph, DataFrame], pair: str = "data+acyclic", **how) -> elect.Result:
    """The elected entities of tables, or of a graph with its partition."""
    if isinstance(source, Schema):
        g = from_tables(source)
        return elect.greedy(g, partition.by_relation(g), pair, stats=lift.table_statistics(source), **how)
    return elect.greedy(*source, pair, **how)
