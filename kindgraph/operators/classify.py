"""Classes of main entities: kind names, property names and value types vote.

Inputs are a row for each entity property: (entity, property, supp, total, lengths), lengths the total length of mentions by type;
and kinds (entity, kind). Everything here is of schema size; profiles are the only data-sized part.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import similarity
from ..functions.text import tokens
from .semantics import ROOT


def named(df: DataFrame, col: str) -> DataFrame:
    return df.select(F.col(col).alias("name")).distinct().withColumn("words", similarity.segments(tokens(F.col("name"))))


#: Words of names of properties that tell what a thing is called.
NAMING = ("name", "label", "title")


def identifiers(properties_of: DataFrame) -> DataFrame:
    """(entity, property, etypes): of identifier-like properties, the types that their values mention; numbers are no such type."""
    words = similarity.segments(tokens(F.col("property")))
    types = F.array_sort(F.map_keys(F.map_filter("lengths", lambda k, v: (v > 0) & (k != "Number"))))
    return properties_of.where(F.arrays_overlap(words, F.array(*map(F.lit, NAMING)))).select("entity", "property", types.alias("etypes"))


def kind_scores(kinds: DataFrame, classes: DataFrame, vectors: DataFrame) -> DataFrame:
    """(entity, class, score): the largest similarity of a class's name to one of the entity's kind names."""
    sim = similarity.words(named(kinds, "kind"), named(classes, "class"), vectors)
    return kinds.join(sim, kinds.kind == sim.a).groupBy("entity", F.col("b").alias("class")).agg(F.max("sim").alias("score"))


def pair_score(properties_of: DataFrame, known: DataFrame, vectors: DataFrame, signals: tuple[str, ...] = ("names", "types")) -> DataFrame:
    """(entity, property, prop, score, supp, domain): similarity of names, in the mean with that of value types where this is not 0."""
    sim = similarity.words(named(properties_of, "property"), named(known, "prop"), vectors).select(F.col("a").alias("property"), F.col("b").alias("prop"), "sim")
    x = properties_of.join(sim, "property").join(known.select("prop", "domain", "range"), "prop")
    t = similarity.types(F.col("range"), F.col("lengths"), F.col("total"))
    names = F.col("sim") if "names" in signals else F.lit(0.0)
    score = F.when(t != 0, (names + t) / 2).otherwise(names) if "types" in signals else names
    if "names" not in signals:
        score = t
    return x.select("entity", "property", "prop", score.alias("score"), "supp", "domain")


def votes(scores: DataFrame, alpha: float = 0.8) -> DataFrame:
    """(entity, class, score): each property's vote by its support and similarity, shared among the classes of the domain."""
    v = scores.where(F.col("score") > alpha).select("entity", F.explode("domain").alias("class"), (F.col("supp") * F.col("score") / F.size("domain")).alias("v"))
    return v.groupBy("entity", "class").agg(F.sum("v").alias("score"))


def decide(total: DataFrame, order: DataFrame, identifiers: DataFrame | None = None, theta: float = 0.3, tie: str = "all") -> DataFrame:
    """(entity, classes): the classes of the highest score over theta. Of several, the one below all others; else the one type that an identifier-like property holds alone; else all of them (or tie='root').

    order: (sub, super), closed. identifiers: (entity, property, etypes), the types found in identifier-like properties.
    """
    top = total.withColumn("r", F.rank().over(Window.partitionBy("entity").orderBy(F.desc(F.round("score", 9))))).where((F.col("r") == 1) & (F.col("score") > theta)).select("entity", "class")
    n = top.groupBy("entity").agg(F.count("*").alias("n"), F.array_sort(F.collect_list("class")).alias("all"))
    below = top.join(order, top["class"] == order["sub"]).select("entity", "sub", F.col("super").alias("class")).join(top, ["entity", "class"]).groupBy("entity", "sub").agg(F.count("*").alias("k"))
    special = below.join(n, "entity").where(F.col("k") == F.col("n") - 1).groupBy("entity").agg(F.min("sub").alias("special"))
    out = n.join(special, "entity", "left")
    if identifiers is not None:
        one = identifiers.groupBy("entity").agg(F.array_distinct(F.flatten(F.collect_list("etypes"))).alias("t")).where(F.size("t") == 1).select("entity", F.element_at("t", 1).alias("only"))
        out = out.join(one, "entity", "left")
    else:
        out = out.withColumn("only", F.lit(None).cast("string"))
    rest = F.col("all") if tie == "all" else F.array(F.lit(ROOT))
    return out.select("entity", F.when(F.col("n") == 1, F.col("all")).when(F.col("special").isNotNull(), F.array("special")).when(F.col("only").isNotNull(), F.array("only")).otherwise(rest).alias("classes"))


def classify(entities: DataFrame, properties_of: DataFrame, kinds: DataFrame, classes: DataFrame, known: DataFrame, order: DataFrame, vectors: DataFrame, alpha: float = 0.8, theta: float = 0.3, signals: tuple[str, ...] = ("kinds", "names", "types"), identifiers: DataFrame | None = None, tie: str = "all") -> DataFrame:
    """(entity, classes) for all of entities (entity); without enough evidence the most general class."""
    total = None
    if "kinds" in signals:
        total = kind_scores(kinds, classes.where(F.col("class") != ROOT), vectors)
    if {"names", "types"} & set(signals):
        v = votes(pair_score(properties_of, known, vectors, signals), alpha)
        total = v if total is None else total.unionByName(v)
    total = total.groupBy("entity", "class").agg(F.sum("score").alias("score"))
    return entities.join(decide(total, order, identifiers, theta, tie), "entity", "left").select("entity", F.coalesce("classes", F.array(F.lit(ROOT))).alias("classes"))
