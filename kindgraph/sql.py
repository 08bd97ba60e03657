"""Results as temporary views, for those who would rather ask in SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession

from .operators import lift
from .operators.elect import Result
from .operators.relate import Relation


def register(spark: SparkSession, result: Result, relations: list[Relation], prefix: str = "") -> list[str]:
    """Views collections, coll_edges, entities and relations of an abstraction; returns their names."""
    c, e = lift.as_frames(spark, result.graph)
    frames = {
        "collections": c,
        "coll_edges": e,
        "entities": spark.createDataFrame([(x.rank, x.root, x.size, x.score, x.coverage, sorted(x.boundary), x.promoted, x.classes) for x in result.entities], "rank int, root string, size long, score double, coverage double, boundary array<string>, promoted boolean, classes array<string>"),
        "relations": spark.createDataFrame([(r.src, r.dst, list(r.inner), r.label) for r in relations], "src string, dst string, path array<string>, label string"),
    }
    for name, df in frames.items():
        df.createOrReplaceTempView(prefix + name)
    return [prefix + n for n in frames]
