"""The experiments: method pairs on samples of each model, sizes of all abstractions, and times by scale."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..graph import Graph, saturate_types, stored, written
from ..operators import boundary, elect, lift, measure, partition, relate
from ..sources import tables, triples
from . import workloads as W

Loader = Callable[[SparkSession, str], tuple]


def _rdf(spark, d):
    order = W.type_order(spark, d)
    own = triples.subjects(W.star_triples(spark, d))
    g = triples.from_subjects(written(saturate_types(Graph(own, own), order).nodes, "subjects"))
    return g, partition.by_types(g, order)


def _pg(spark, d):
    g = triples.from_property_graph(*W.property_graph(spark, d))
    return g, partition.by_label_set(g)


def _untyped(spark, d):
    g = stored(triples.from_triples(W.document_triples(spark, d)))
    return g, partition.by_cliques(g)


def _sample(spark, d):
    g = tables.from_tables(W.samples(spark, d))
    return g, partition.by_relation(g)


DATASETS: dict[str, Loader] = {
    "star": W.star_graph, "two-way star": lambda s, d: W.star_graph(s, d, True), "order documents": lambda s, d: W.json_graph(W.order_documents(s, d)), "conversations": lambda s, d: W.json_graph(W.conversation_documents(s, d)),
    "events": lambda s, d: W.json_graph(W.event_documents(s, d)), "keyed documents": lambda s, d: W.json_graph(W.keyed_documents(s, d)), "pages": W.page_graph, "auction": W.auction_graph, "triples": _rdf, "untyped triples": _untyped, "property graph": _pg, "sample": _sample,
}
#: One dataset for each model, for comparing methods.
COMPARED = {"json": "order documents", "pg": "property graph", "rdf": "triples", "xml": "auction"}


def compactness(spark: SparkSession, sf_dir: str, names: list[str] | None = None, e_max: int = 5) -> DataFrame:
    """(dataset, collections, entities, relations, coverage, depth, cyclic, relations_cut) by the recommended method; relations_cut tells that the search for relations ended at a limit."""
    out = []
    for name in names or list(DATASETS):
        r = elect.greedy(*DATASETS[name](spark, sf_dir), e_max=e_max)
        roots = [e.root for e in r.entities]
        rel, cut = relate.paths(r.graph, roots, include_self=len(roots) == 1)
        deep = max((measure.depth(r.graph, e.root, e.boundary) for e in r.entities), default=0)
        out.append((name, len(r.graph.size), len(roots), len(rel), round(r.entities[-1].coverage, 4) if r.entities else 0.0, deep, any(e.in_cycle for e in r.graph.edges.values()), cut))
    return spark.createDataFrame(out, "dataset string, collections int, entities int, relations int, coverage double, depth int, cyclic boolean, relations_cut boolean")


def compared(spark: SparkSession, sf_dir: str, models: list[str] | None = None, pairs: list[str] | None = None, e_max: int = 5) -> DataFrame:
    """(model, method, rank, root, coverage): what each pair of score and boundary elects on a dataset of each model."""
    out = []
    for model in models or list(COMPARED):
        g, m = DATASETS[COMPARED[model]](spark, sf_dir)
        stats = written(lift.graph_statistics(g, m), "statistics")
        for pair in pairs or list(boundary.PAIRS):
            out += [(model, pair, e.rank, e.root, round(e.coverage, 4)) for e in elect.greedy(g, m, pair, e_max=e_max, stats=stats).entities]
    return spark.createDataFrame(out, "model string, method string, rank int, root string, coverage double")


def scaling(spark: SparkSession, sf_dirs: list[str], names: list[str]) -> DataFrame:
    """(dataset, nodes, stage, seconds) for each scale; measure.scaling_slope over a dataset's rows tells whether a stage is linear."""
    out = []
    for name in names:
        for d in sf_dirs:
            load, (g, m) = measure.timed(lambda: DATASETS[name](spark, d))
            lifting, cg = measure.timed(lambda: lift.collection_graph(g, m))
            electing, _ = measure.timed(lambda: elect.greedy(g, m))
            n = sum(cg.size.values())
            out += [(name, n, stage, t) for stage, t in (("load", load), ("collection graph", lifting), ("election", electing))]
    return spark.createDataFrame(out, "dataset string, nodes long, stage string, seconds double")


def scales(sf_dir: str) -> list[str]:
    """The given tables' folders beside sf_dir, up to its own scale, smallest first; sf_dir alone if its name is no scale."""
    top, _, own = sf_dir.rstrip("/").rpartition("/")
    known = ["sf0.001", "sf0.01", "sf0.1"]
    return [f"{top}/{x}" for x in known[:known.index(own) + 1]] if own in known else [sf_dir]


def slopes(times: DataFrame) -> DataFrame:
    """(dataset, stage, nodes, seconds, slope) of scaling's rows: slope is that of seconds against nodes, both as logarithms, over all scales; about 1 is linear, less is overhead."""
    rows = times.collect()  # a few for each dataset and scale
    out = []
    for r in rows:
        of = sorted((x.nodes, x.seconds) for x in rows if (x.dataset, x.stage) == (r.dataset, r.stage))
        out.append((r.dataset, r.stage, r.nodes, r.seconds, round(measure.scaling_slope(of), 3) if len(of) > 1 else None))
    return times.sparkSession.createDataFrame(out, "dataset string, stage string, nodes long, seconds double, slope double")
