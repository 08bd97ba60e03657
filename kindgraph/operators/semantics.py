"""Classes and properties to classify by: seeds, a user's own, harvested from a knowledge base, or from a catalog of columns.

classes: (class, parent). properties: (prop, domain, range, source).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import closure

ROOT = "Thing"
#: The seed classes.
SEEDS = ("Person", "Place", "Organization", "CreativeWork", "Event", "Product")
#: Properties given by hand: name, domain, range; an empty range is any text.
MANUAL = (
    ("birthday", ["Person"], ["Date"]), ("email", ["Person", "Organization"], ["Email"]), ("gender", ["Person"], []), ("nationality", ["Person"], ["Place"]), ("balance", ["Person", "Organization"], ["Number"]),
    ("country", ["Place"], ["Place"]), ("region", ["Place"], ["Place"]), ("address", ["Organization", "Person"], ["Place"]), ("website", ["Organization"], ["Url"]), ("phone", ["Organization", "Person"], ["Phone"]),
    ("title", ["CreativeWork"], []), ("language", ["CreativeWork"], []), ("text", ["CreativeWork"], []), ("quality", ["CreativeWork"], ["Number"]),
    ("date", ["Event"], ["Date"]), ("priority", ["Event"], []), ("status", ["Event"], []),
    ("price", ["Product"], ["Number"]), ("brand", ["Product"], []), ("size", ["Product"], ["Number"]),
)
PROPERTIES = "prop string, domain array<string>, range array<string>, source string"


def seed(spark: SparkSession, more: tuple[str, ...] = ()) -> DataFrame:
    return spark.createDataFrame([(ROOT, None), *((c, ROOT) for c in (*SEEDS, *more))], "class string, parent string")


def user_properties(spark: SparkSession, rows=MANUAL) -> DataFrame:
    return spark.createDataFrame([(p, d, r, "user") for p, d, r in rows], PROPERTIES)


def anchor(classes: DataFrame, mapping: DataFrame) -> DataFrame:
    """(class, kb_class) of mapping (class, kb_class) for known classes."""
    return classes.select("class").join(mapping, "class")


def harvest(triples: DataFrame, anchors: DataFrame | None = None, exclude: tuple[str, ...] = ("rdf:type",)) -> DataFrame:
    """(class, property): properties of the resources of each class in a knowledge base; with anchors, classes are named as here."""
    t = triples.where("p = 'rdf:type'").select("s", F.col("o").alias("kb_class"))
    if anchors is not None:
        t = t.join(F.broadcast(anchors), "kb_class")
    else:
        t = t.withColumn("class", F.col("kb_class"))
    p = triples.where(~F.col("p").isin(*exclude)).select("s", "p")
    return p.join(t, "s").select("class", F.col("p").alias("property")).distinct()


def as_properties(harvested: DataFrame, source: str = "kb") -> DataFrame:
    return harvested.groupBy(F.col("property").alias("prop")).agg(F.array_sort(F.collect_set("class")).alias("domain")).select("prop", "domain", F.array().cast("array<string>").alias("range"), F.lit(source).alias("source"))


def from_catalog(catalog: DataFrame, classes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """properties and enlarged classes from catalog (column, domain, range): its domains and ranges become classes."""
    p = catalog.select(F.col("column").alias("prop"), "domain", "range", F.lit("catalog").alias("source"))
    new = catalog.select(F.explode(F.array_union("domain", "range")).alias("class")).distinct().join(classes.select("class"), "class", "left_anti").withColumn("parent", F.lit(ROOT))
    return p, classes.unionByName(new)


def hierarchy(classes: DataFrame) -> DataFrame:
    """(sub, super): closure of the class order."""
    return closure(classes.where("parent is not null").select(F.col("class").alias("sub"), F.col("parent").alias("super")))
