"""Measures: schema sizes, compactness, rankings, accuracy, depth, agreement and scaling."""

from __future__ import annotations

import math
import time
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .lift import CollectionGraph


def depth(cg: CollectionGraph, root: str, boundary: set[str]) -> int:
    """Longest shortest way from the root within its boundary, in collections."""
    found, ring, n = {root}, {root}, 0
    while ring := {d for c in ring for d in cg.children(c) if d in boundary} - found:
        found |= ring
        n += 1
    return n


def json_schema_size(df: DataFrame, col: str) -> DataFrame:
    """(kind, n): nodes of the one schema that all documents fit ('fused'), and of all distinct documents' schemas ('union')."""
    count = lambda s: F.regexp_count(s, F.lit(r"[A-Za-z0-9_`]+: |ARRAY<|OBJECT<"))
    v = df.select(F.parse_json(F.col(f"`{col}`").cast("string")).alias("v"))
    one = v.agg(F.schema_of_variant_agg("v").alias("s")).select(F.lit("fused").alias("kind"), count(F.col("s")).cast("long").alias("n"))
    each = v.select(F.schema_of_variant("v").alias("s")).distinct().select(F.lit("union").alias("kind"), F.sum(count(F.col("s"))).over(Window.partitionBy()).alias("n")).limit(1)
    return one.unionByName(each.select("kind", F.col("n").cast("long").alias("n")))


def pg_schema_size(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """(kind, n): node types (label set and property set), and edge types (label set between node types)."""
    t = lambda df: F.to_json(F.struct(F.array_sort("labels").alias("l"), F.array_sort(F.map_keys("props")).alias("p")))
    v = vertices.select("id", t(vertices).alias("t"))
    e = edges.select("src", "dst", F.array_sort("labels").alias("l")).join(v.select(F.col("id").alias("src"), F.col("t").alias("ts")), "src").join(v.select(F.col("id").alias("dst"), F.col("t").alias("td")), "dst")
    return v.agg(F.count_distinct("t").alias("n")).select(F.lit("types").alias("kind"), "n").unionByName(e.select("ts", "l", "td").distinct().agg(F.count("*").alias("n")).select(F.lit("edges").alias("kind"), "n"))


def rdf_shapes(triples: DataFrame, type_property: str = "rdf:type") -> DataFrame:
    """(kind, n): node shapes, one for each type, and property shapes, one for each type and property."""
    types = triples.where(F.col("p") == type_property).select("s", F.col("o").alias("t"))
    p = triples.where(F.col("p") != type_property).select("s", "p").distinct().join(types, "s").select("t", "p").distinct()
    return types.agg(F.count_distinct("t").alias("n")).select(F.lit("node_shapes").alias("kind"), "n").unionByName(p.agg(F.count("*").alias("n")).select(F.lit("property_shapes").alias("kind"), "n"))


def compactness(spark: SparkSession, cg: CollectionGraph, n_entities: int, n_relations: int) -> DataFrame:
    return spark.createDataFrame([("collections", len(cg.size)), ("collection_edges", len(cg.edges)), ("entities", n_entities), ("relations", n_relations)], "kind string, n long")


def rank_table(rankings: DataFrame) -> DataFrame:
    """(dataset, method, first, top3) of rankings (evaluator, dataset, method, rank), with a total for each method as dataset 'total'."""
    agg = [F.count_if(F.col("rank") == 1).alias("first"), F.count_if(F.col("rank") <= 3).alias("top3")]
    return rankings.rollup("method", "dataset").agg(*agg).where("method is not null").select(F.coalesce("dataset", F.lit("total")).alias("dataset"), "method", "first", "top3")


def accuracy(found: Iterable, truth: Iterable) -> dict[str, float]:
    found, truth = set(found), set(truth)
    hit = len(found & truth)
    p, r = (hit / len(found) if found else 0.0), (hit / len(truth) if truth else 0.0)
    return {"precision": p, "recall": r, "f1": 2 * p * r / (p + r) if p + r else 0.0}


def agreement(roots: dict[str, list[str]]) -> list[tuple[str, str, float]]:
    """Jaccard coefficient of the roots that each two methods chose."""
    names = sorted(roots)
    return [(a, b, len(set(roots[a]) & set(roots[b])) / max(1, len(set(roots[a]) | set(roots[b])))) for i, a in enumerate(names) for b in names[i + 1:]]


def relevance(grades: DataFrame) -> DataFrame:
    """(grade, n, share) of grades (collection, grade)."""
    n = grades.groupBy("grade").agg(F.count("*").alias("n"))
    return n.withColumn("share", F.round(F.col("n") / F.sum("n").over(Window.partitionBy()), 6))


def timed(stage):
    """(seconds, result) of a call."""
    began = time.perf_counter()
    out = stage()
    return time.perf_counter() - began, out


def scaling_slope(points: list[tuple[float, float]]) -> float:
    """Least-squares slope of log seconds over log size: 1 is linear."""
    x, y = [math.log(a) for a, _ in points], [math.log(b) for _, b in points]
    mx, my = sum(x) / len(x), sum(y) / len(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y)) / sum((a - mx) ** 2 for a in x)
