"""Source mixing by hierarchical budgets (operator 3).

Leaves are (domain, lang, source); each level has whole-number weights. A budget of tokens flows down: among the
children of a node it is shared by weight, but no child gets more than its subtree holds over the allowed epochs;
what a short child cannot take goes to its siblings by weight, and leaves the node only where all of them are
full. As every subtree's capacity is known, one pass from the root does this: of a node's children in the order of
capacity for weight, the first ones that are full are full, the others share the rest.

A leaf spends its tokens epoch by epoch. Whole epochs take every document; of the last one it takes the documents that
begin before the tokens run out, in an order seeded for that epoch. To find the cut without sorting a hot
leaf in one task, documents are first summed into buckets of their order key; only the bucket that holds the cut is
sorted. Documents are never cut.

Null texts have no tokens: they cost nothing and come along with every epoch begun. Null language, source or
domain is the empty one. Weights not given are `default_weight`; zero takes nothing. Repeated rows count each and share
their order key; ties keep all of them or none.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import BLANK, read_table, saved

LEVELS = ("domain", "lang", "source")
_BIG = "decimal(38,0)"


def weight_of(levels: list[str], weights: dict[tuple[str, ...], int], default_weight: int):
    """A node's weight as a column, from its path; weights is a parameter of bounded size."""
    path = F.to_json(F.array(*levels))
    known = {json.dumps(list(k), ensure_ascii=False, separators=(",", ":")): v for k, v in weights.items() if len(k) == len(levels)}
    out = F.lit(default_weight)
    for k, v in sorted(known.items()):
        out = F.when(path == k, F.lit(v)).otherwise(out)
    return out.cast(_BIG)


def share_out(children: DataFrame, parent: list[str], name: str) -> DataFrame:
    """children (parent path, name, weight, capacity, budget of the parent) with their allotment `got`.

    In order of capacity for weight, a child is full if its fair share of what is left at its turn is not below its capacity. The others share the rest; what division leaves over goes one by one to the first of them with room.
    """
    w = Window.partitionBy(*parent).orderBy(F.col("ratio").asc_nulls_last(), name)
    before, after = w.rowsBetween(Window.unboundedPreceding, -1), w.rowsBetween(0, Window.unboundedFollowing)
    zero = F.lit(0).cast(_BIG)
    x = children.withColumn("ratio", F.when(F.col("weight") > 0, F.col("capacity").cast("double") / F.col("weight").cast("double")))
    x = x.withColumn("left", F.greatest(F.col("budget") - F.coalesce(F.sum("capacity").over(before), zero), zero)).withColumn("shares", F.sum("weight").over(after))
    x = x.withColumn("full", (F.col("weight") > 0) & (F.col("left") * F.col("weight") >= F.col("capacity") * F.col("shares")))
    # a child after the first that is not full cannot be full; its rest and shares are those of that first one
    x = x.withColumn("open", F.sum(F.when(F.col("full"), 0).otherwise(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    first = Window.partitionBy(*parent).orderBy(F.col("ratio").asc_nulls_last(), name)
    x = x.withColumn("rest", F.max(F.when(F.col("open") == 1, F.col("left"))).over(Window.partitionBy(*parent))).withColumn("of", F.max(F.when(F.col("open") == 1, F.col("shares"))).over(Window.partitionBy(*parent)))
    fair = F.when((F.col("weight") > 0) & (F.col("of") > 0), F.expr("least(capacity, cast(rest * weight div of as decimal(38,0)))")).otherwise(zero)
    x = x.withColumn("fair", F.when(F.col("open") == 0, F.col("capacity")).otherwise(fair).cast(_BIG))
    spare = F.when((F.col("open") > 0) & (F.col("weight") > 0) & (F.col("fair") < F.col("capacity")), 1).otherwise(0)
    x = x.withColumn("over", F.col("rest") - F.sum(F.when(F.col("open") > 0, F.col("fair"))).over(Window.partitionBy(*parent))).withColumn("turn", F.sum(spare).over(first.rowsBetween(Window.unboundedPreceding, 0)))
    return x.withColumn("got", (F.col("fair") + F.when((spare == 1) & (F.col("turn") <= F.col("over")), 1).otherwise(0)).cast(_BIG)).drop("ratio", "left", "shares", "full", "open", "rest", "of", "fair", "over", "turn")


def budgets(leaves: DataFrame, share_percent: int, epochs: int, weights: dict, default_weight: int) -> DataFrame:
    """(domain, lang, source, tokens, n_docs, allotted) for leaves (domain, lang, source, tokens, n_docs)."""
    nodes = leaves.withColumn("capacity", (F.col("tokens") * epochs).cast(_BIG))
    budget = leaves.agg(F.expr(f"cast(coalesce(sum(tokens), 0) * {share_percent} div 100 as {_BIG})").alias("budget"))
    parents = None
    for depth in range(1, len(LEVELS) + 1):
        path = list(LEVELS[:depth])
        at = nodes.groupBy(*path).agg(F.sum(F.when(weight_of(list(LEVELS), weights, default_weight) > 0, F.col("capacity")).otherwise(0)).cast(_BIG).alias("capacity")).withColumn("weight", weight_of(path, weights, default_weight))
        at = at.withColumn("capacity", F.when(F.col("weight") > 0, F.col("capacity")).otherwise(0).cast(_BIG))
        at = at.crossJoin(F.broadcast(budget)) if parents is None else at.join(parents, path[:-1])  # budget is one row
        parents = share_out(at.withColumn("top", F.lit(0)), path[:-1] or ["top"], path[-1]).select(*path, F.col("got").alias("budget"))
    return leaves.join(parents.withColumnRenamed("budget", "allotted"), list(LEVELS)).withColumn("allotted", F.col("allotted").cast("long"))


def order_key(doc_id, epoch, seed: int):
    return F.md5(F.concat_ws(":", F.lit(str(seed)), epoch.cast("string"), F.coalesce(doc_id.cast("string"), F.lit(""))))


def mixed(docs: DataFrame, domain, share_percent: int = 60, epochs: int = 2, weights: dict | None = None, default_weight: int = 1, seed: int = 7, digits: int = 3, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """(doc_id, domain, lang, source, n_tokens, copies) of documents that are taken, copies the number of times.

    share_percent: the budget, in hundredths of all tokens. digits: hexadecimal digits of the order key that make a bucket.
    """
    name = lambda c: F.coalesce(c.cast("string"), F.lit(""))
    n = F.size(F.filter(F.split(F.coalesce(F.col(f"`{text_col}`"), F.lit("")), BLANK), lambda w: w != "")).cast("long")
    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), name(domain).alias("domain"), name(F.col(f"`{lang_col}`")).alias("lang"), name(F.col(f"`{source_col}`")).alias("source"), n.alias("n_tokens"))
    rows = saved(rows, "token-counts")
    leaves = rows.groupBy(*LEVELS).agg(F.sum("n_tokens").alias("tokens"), F.count("*").alias("n_docs"))
    plan = budgets(leaves, share_percent, epochs, weights or {}, default_weight)
    plan = saved(plan.withColumn("epoch", F.when(F.col("tokens") > 0, F.expr("allotted div tokens")).otherwise(0)).withColumn("need", F.when(F.col("tokens") > 0, F.col("allotted") % F.col("tokens")).otherwise(0)), "budgets")
    keyed = rows.join(plan.select(*LEVELS, "epoch", "need"), list(LEVELS)).withColumn("key", order_key(F.col("doc_id"), F.col("epoch"), seed)).withColumn("bucket", F.substring("key", 1, digits))
    sums = keyed.where("need > 0").groupBy(*LEVELS, "need", "bucket").agg(F.sum("n_tokens").alias("tokens"))
    upto = Window.partitionBy(*LEVELS).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    cut = sums.withColumn("before", F.coalesce(F.sum("tokens").over(upto), F.lit(0))).where((F.col("before") < F.col("need")) & (F.col("before") + F.col("tokens") >= F.col("need"))).select(*LEVELS, F.col("bucket").alias("cut"), "before")
    rows = keyed.join(cut, list(LEVELS), "left")
    within = Window.partitionBy(*LEVELS).orderBy("key")
    at = rows.where(F.col("bucket") == F.col("cut")).withColumn("upto", F.sum("n_tokens").over(within)).withColumn("own", F.sum("n_tokens").over(Window.partitionBy(*LEVELS, "key"))).withColumn("more", (F.col("before") + F.col("upto") - F.col("own") < F.col("need")).cast("int")).drop("upto", "own")
    rest = rows.where(~(F.col("bucket") == F.col("cut")) | F.col("cut").isNull()).withColumn("more", F.coalesce(F.col("bucket") < F.col("cut"), F.lit(False)).cast("int"))
    out = at.unionByName(rest).withColumn("copies", (F.col("epoch") + F.col("more")).cast("int"))
    return out.where("copies > 0").select("doc_id", *LEVELS, "n_tokens", "copies")


def domain_of(source, domains: int = 3):
    """The given tables have no domains: sources are put into some by checksum."""
    return F.concat(F.lit("d"), (F.crc32(source.cast("binary")) % domains).cast("string"))


#: Weights of the query and the pipeline: domains, then some languages and sources below them.
WEIGHTS = {("d0",): 3, ("d1",): 2, ("d2",): 1, ("d0", "de"): 2, ("d0", "en"): 4, ("d1", "en"): 1, ("d1", "fr"): 2, ("d2", "es"): 5, ("d0", "en", "src0"): 3, ("d1", "en", "src0"): 3, ("d2", "en", "src0"): 3}


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return mixed(docs, domain_of(F.col("source")), weights=WEIGHTS)
