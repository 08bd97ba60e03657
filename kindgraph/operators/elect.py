"""Greedy election of main entities, with masking of what an elected entity owns.

The loop is over at most e_max entities. Where an elected root takes whole collections with it, which the collection graph itself tells, what is left
follows from the collection graph, and no data is read. Only where a collection is masked in part are its nodes found, level by level
along boundary edges from the collections that went as a whole, by joins of the frontier with the edges; then node and edge tables with their flags are written,
so plans do not grow and a lost executor costs no earlier round. Rounds that took whole collections are marked in the same pass.
Whether the target coverage is reached is known before the last round is masked, so that round's joins are saved.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import Graph, written
from . import lift
from .boundary import BOUNDERS, PAIRS
from .lift import CollectionGraph, lifted, statistics
from .score import SCORERS


@dataclass
class Entity:
    rank: int
    root: str
    size: int
    score: float
    coverage: float
    boundary: set[str]
    promoted: bool = False
    classes: list[str] = field(default_factory=list)


@dataclass
class Result:
    entities: list[Entity]
    graph: CollectionGraph
    #: Collection graph after each masked round.
    residual: list[CollectionGraph]
    nodes: DataFrame | None = None
    edges: DataFrame | None = None

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(e.rank, e.root, e.size, round(e.coverage, 6)) for e in self.entities], "rank int, root string, size long, coverage double")


def coverage(cg: CollectionGraph, owned: set[str], denominator: str = "own_weight") -> float:
    """Own weight of the leaf collections in owned, by that of all (or by the number of leaves)."""
    total = sum(cg.own_weight.values()) if denominator == "own_weight" else cg.n_leaves()
    return sum(cg.own_weight[c] for c in owned if c in cg.own_weight) / total if total else 0.0


def best(cg: CollectionGraph, scores: dict[str, float], barred: set[str]) -> str | None:
    able = [c for c in cg.size if c not in barred and cg.eligible(c)]
    return min(able, key=lambda c: (-round(scores.get(c, 0.0), 12), -cg.size[c], c), default=None)


@dataclass
class Round:
    """What an election masked: the collections that went as a whole, and the boundary edges."""

    dead: set[str]
    used: set[tuple[str, str]]


def whole(cg: CollectionGraph, root: str, used: set[tuple[str, str]]) -> tuple[set[str], bool]:
    """The collections that go as a whole with root along used edges, as all their nodes have a parent among what goes; and whether others are reached in part."""
    dead, todo = {root}, [root]
    out: dict[str, list[str]] = {}
    for a, b in used:
        out.setdefault(a, []).append(b)
    while todo:
        c = todo.pop()
        for d in out.get(c, ()):
            if d not in dead and cg.edges[c, d].n_dst == cg.size[d]:
                dead.add(d)
                todo.append(d)
    partly = any(a in dead and b not in dead and cg.size[b] and cg.edges[a, b].n_edges for a, b in used)
    return dead, partly


def without(cg: CollectionGraph, dead: set[str]) -> CollectionGraph:
    """The collection graph after whole collections went: edges from and to them go, all others keep their statistics."""
    now = CollectionGraph({c: 0 if c in dead else n for c, n in cg.size.items()}, {}, dict(cg.role), {k: replace(e) for k, e in cg.edges.items() if k[0] not in dead and k[1] not in dead})
    now.own_weight = {c: 0 for c in cg.size}
    for (_, d), e in now.edges.items():
        if now.role.get(d) == "value":
            now.own_weight[d] += e.n_edges
    return now


def greedy(g: Graph, membership: DataFrame, pair: str = "data+acyclic", e_max: int = 5, cov_min: float = 1.0, cycle_flags: str = "original", min_gain: float | None = None, denominator: str = "own_weight", mask_last: bool = False, stats: DataFrame | None = None, by_data: bool = False) -> Result:
    """stats: STATS of the graph where they are known already, such as from column aggregates. by_data: mask by the data even where the collection graph tells the result, for tests."""
    scorer, bounder, update = PAIRS[pair]
    tables: tuple[DataFrame, DataFrame] | None = None

    def data() -> tuple[DataFrame, DataFrame]:
        nonlocal tables
        if tables is None:
            tables = tuple(written(x, "lifted") for x in lifted(g, membership))
        return tables

    original = lift.collected(lift.graph_statistics(g, membership, data) if stats is None else stats)
    out = Result([], original, [])
    now, barred, owned, waiting = original, set(), set(), []
    while len(out.entities) < e_max:
        scores = SCORERS[scorer](now)
        root = best(now, scores, barred)
        if root is None:
            break
        found, used = BOUNDERS[bounder](now, root, {e.root for e in out.entities})
        new = coverage(original, owned | found, denominator)
        if min_gain is not None and out.entities and new - out.entities[-1].coverage < min_gain:
            barred.add(root)
            continue
        owned |= found
        out.entities.append(Entity(len(out.entities) + 1, root, now.size[root], scores[root], new, found))
        barred |= found if update == "bar" else {root}
        if (new >= cov_min or len(out.entities) == e_max) and not mask_last:
            break
        if update == "mask":
            dead, partly = ({root}, True) if by_data else whole(now, root, used)
            waiting.append(Round(dead, used))
            if partly:
                tables = mask(g, *data(), waiting)
                now, waiting = residual(g, *tables, original), []
            else:
                now = without(now, dead)
            if cycle_flags != "original":
                now.mark_cycles()
            out.residual.append(now)
            if new >= cov_min:
                break
    if tables is not None:
        out.nodes, out.edges = tables if not waiting else mask(g, *tables, waiting)
    return out


def mask(g: Graph, nodes: DataFrame, edges: DataFrame, rounds: list[Round]) -> tuple[DataFrame, DataFrame]:
    """nodes and edges with flags after what the rounds masked is excluded. All rounds but the last took whole collections."""
    if "alive" not in nodes.columns:
        nodes = nodes.withColumn("alive", F.lit(True)).withColumn("orphans", F.array().cast("array<string>"))
        edges = edges.withColumns({c: F.lit(True) for c in ("src_alive", "link_alive", "dst_alive")})
    for r in rounds:
        last = r is rounds[-1]
        gone = parts(edges, r) if last else None
        nodes, edges = marked(g, nodes, edges, r, gone)
    keep = ["node_id", "coll", "is_leaf", "attrs", "alive", "orphans"]
    return written(nodes.select(*keep), "nodes"), written(edges.select("src", "dst", "src_coll", "link", "dst_coll", "src_alive", "link_alive", "dst_alive"), "edges")


def _pairs(a, b, used: set[tuple[str, str]]):
    """Whether a pair of columns is one of the collection graph's edges in used."""
    return F.concat_ws("\x1f", a, b).isin(sorted("\x1f".join(x) for x in used)) if used else F.lit(False)


def inside(edges: DataFrame, used: set[tuple[str, str]]) -> DataFrame:
    """edges with in_first and in_all: whether an edge's first half, and all of it, lies in the boundary."""
    first = _pairs(F.col("src_coll"), F.coalesce("link", "dst_coll"), used)
    second = F.col("link").isNull() | _pairs(F.col("link"), F.col("dst_coll"), used)
    return edges.withColumn("in_first", first).withColumn("in_all", F.col("in_first") & second)


def parts(edges: DataFrame, r: Round) -> DataFrame | None:
    """(node_id) of the masked nodes of collections that do not go as a whole; None if there are none."""
    e = inside(edges, r.used).where(F.col("in_all") & F.col("src_alive") & F.col("link_alive") & F.col("dst_alive") & ~F.col("dst_coll").isin(sorted(r.dead))).select("src", "dst", "src_coll")
    e = written(e, "boundary-edges")  # edges into collections masked in part
    gone = front = written(e.where(F.col("src_coll").isin(sorted(r.dead))).select(F.col("dst").alias("node_id")).distinct(), "frontier")
    inner = e.where(~F.col("src_coll").isin(sorted(r.dead)))
    if inner.isEmpty():
        return gone
    while not front.isEmpty():
        front = written(inner.join(front.withColumnRenamed("node_id", "src"), "src", "left_semi").select(F.col("dst").alias("node_id")).distinct().join(gone, "node_id", "left_anti"), "frontier")
        gone = gone.unionByName(front)
    return gone


def marked(g: Graph, nodes: DataFrame, edges: DataFrame, r: Round, gone: DataFrame | None) -> tuple[DataFrame, DataFrame]:
    """nodes and edges with their flags after the nodes of whole collections, and those of gone, went."""
    links: dict[str, list[str]] = {}
    for a, b in sorted(r.used):
        links.setdefault(a, []).append(b)
    owned = F.lit(None).cast("array<string>")
    if links:
        owned = F.try_element_at(F.create_map(*[x for a, bs in links.items() for x in (F.lit(a), F.array(*map(F.lit, bs)))]), F.col("coll"))
    owned = F.coalesce(owned, F.array().cast("array<string>"))
    dead = lambda c: F.col(c).isin(sorted(r.dead))
    hit = lambda coll: dead(coll)
    n, x = nodes, inside(edges, r.used)
    n, x = n.withColumn("hit", hit("coll")), x.withColumn("hit_src", hit("src_coll")).withColumn("hit_dst", hit("dst_coll"))
    if gone is not None:
        mark = lambda c, as_: gone.select(F.col("node_id").alias(c), F.lit(True).alias(as_))
        n = n.join(mark("node_id", "also"), "node_id", "left").withColumn("hit", F.col("hit") | F.col("also").isNotNull()).drop("also")
        x = x.join(mark("src", "a"), "src", "left").join(mark("dst", "b"), "dst", "left").withColumn("hit_src", F.col("hit_src") | F.col("a").isNotNull()).withColumn("hit_dst", F.col("hit_dst") | F.col("b").isNotNull()).drop("a", "b")
    link = lambda a: F.when(a == "", F.concat("coll", F.lit("#"))).otherwise(g.link(F.col("coll"), a))
    n = n.withColumn("owned", owned)
    n = n.withColumn("orphans", F.when(F.col("hit") & F.col("alive"), F.filter("attrs", lambda a: ~F.array_contains("owned", link(a)))).otherwise(F.col("orphans"))).withColumn("alive", F.col("alive") & ~F.col("hit")).drop("hit", "owned")
    x = x.withColumn("link_alive", F.col("link_alive") & ~(F.col("hit_src") & F.col("src_alive") & F.col("in_first"))).withColumn("src_alive", F.col("src_alive") & ~F.col("hit_src")).withColumn("dst_alive", F.col("dst_alive") & ~F.col("hit_dst"))
    return n, x.drop("hit_src", "hit_dst", "in_first", "in_all")


def residual(g: Graph, nodes: DataFrame, edges: DataFrame, original: CollectionGraph) -> CollectionGraph:
    """The collection graph of what is left. Leaves and cycle flags stay those of the loaded graph."""
    now = lift.collected(statistics(g, nodes, edges))
    for c, role in original.role.items():
        now.size.setdefault(c, 0)
        now.own_weight.setdefault(c, 0)
        now.role[c] = role
    for k, e in now.edges.items():
        e.in_cycle = original.edges[k].in_cycle if k in original.edges else e.in_cycle
    return now
