"""Relational tables and CSV files as graphs."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import Graph, as_nodes, refs, written

#: A foreign key: child table, column, parent table, column.
FK = tuple[str, str, str, str]
TYPES = ("bigint", "double", "boolean", "timestamp")


@dataclass
class Schema:
    tables: dict[str, DataFrame]
    keys: dict[str, tuple[str, ...]]
    fks: list[FK]
    #: With an inverse link from the parent for each foreign key.
    inverse: bool = False


def row_id(name: str, df: DataFrame, key: tuple[str, ...]):
    """A row's id: its declared key, or its place in the files of a scan, or else a digest of all its columns and its number among equal rows."""
    if key:
        return df, F.concat_ws("\x1f", F.lit(name), *[F.col(f"`{c}`").cast("string") for c in key])
    if _one_scan(df):
        at = df.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_row"))
        files = df.inputFiles()
        return at, F.concat_ws("\x1f", F.lit(name), *(["_file"] if len(files) != 1 else []), F.col("_row").cast("string"))
    from pyspark.sql import Window

    digest = F.sha2(F.concat_ws("\x1f", *[F.coalesce(F.col(f"`{c}`").cast("string"), F.lit("\x00")) for c in df.columns]), 256)
    x = df.withColumn("_digest", digest)
    x = x.withColumn("_copy", F.row_number().over(Window.partitionBy("_digest").orderBy("_digest")))
    return x, F.concat_ws("\x1f", F.lit(name), "_digest", "_copy")


def _one_scan(df: DataFrame) -> bool:
    """Whether each row of df is a row of one scan of Parquet files, and no two are the same."""
    node = df._jdf.queryExecution().analyzed()
    while node.nodeName() in ("Project", "Filter", "SubqueryAlias"):
        node = node.children().head()
    return node.nodeName() == "LogicalRelation" and " parquet" in node.toString() and bool(df.inputFiles())


def from_tables(s: Schema, keep_fk_values: bool = False) -> Graph:
    """A node for each row with its non-null columns as attributes, an edge for each foreign-key value in place of the value (or besides it)."""
    nodes = edges = None
    in_rows = all(tuple(s.keys.get(p, ())) == (pc,) for _, _, p, pc in s.fks)  # then a row holds the ids of all its parents
    for name, df in s.tables.items():
        own = {c: (p, pc) for t, c, p, pc in s.fks if t == name}
        x, rid = row_id(name, df, s.keys.get(name, ()))
        attrs = F.filter(F.array(*[F.when(F.col(f"`{c}`").isNotNull(), F.lit(c)) for c in df.columns if keep_fk_values or c not in own]), lambda a: a.isNotNull())
        far = [(out, label, F.concat(F.lit(p + "\x1f"), F.col(f"`{c}`").cast("string"))) for c, (p, _) in own.items() for out, label in ((True, c), (False, f"inv_{c}"))[: 2 if s.inverse else 1]]
        part = as_nodes(x, rid, F.array(F.lit(name)), F.lit(name), attrs=attrs, refs=refs(*far) if in_rows else None)
        nodes = part if nodes is None else nodes.unionByName(part)
        for c, (parent, pc) in own.items():
            if tuple(s.keys.get(parent, ())) == (pc,):  # the parent's id follows from the value
                target = F.concat_ws("\x1f", F.lit(parent), F.col(f"`{c}`").cast("string"))
                e = x.where(F.col(f"`{c}`").isNotNull()).select(rid.alias("src"), target.alias("dst"), F.lit(c).alias("label"))
            else:
                y, pid = row_id(parent, s.tables[parent], s.keys.get(parent, ()))
                e = x.select(rid.alias("src"), F.col(f"`{c}`").alias("_v")).join(y.select(pid.alias("dst"), F.col(f"`{pc}`").alias("_v")), "_v").select("src", "dst", F.lit(c).alias("label"))
            edges = e if edges is None else edges.unionByName(e)
            if s.inverse:
                edges = edges.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(f"inv_{c}").alias("label")))
    spark = next(iter(s.tables.values())).sparkSession
    parents = sorted({p for _, _, p, _ in s.fks})
    targets = "path in (" + ", ".join("'" + p.replace("\\", "\\\\").replace("'", "\\'") + "'" for p in parents) + ")" if parents else "false"
    return Graph(nodes, spark.createDataFrame([], "src string, dst string, label string") if edges is None else edges, targets=targets)


def from_csv(spark: SparkSession, path: str, name: str, header: bool = False, **options) -> Graph:
    """A CSV file as one table; columns without names are attr1, attr2, ..."""
    return from_tables(Schema({name: csv_table(spark, path, header, **options)}, {}, []))


def csv_table(spark: SparkSession, path: str, header: bool = False, **options) -> DataFrame:
    df = spark.read.options(**options).csv(path, header=header)
    return df if header else df.toDF(*[f"attr{i + 1}" for i in range(len(df.columns))])


def value_types(df: DataFrame) -> DataFrame:
    """(column_name, inferred_type): the first of TYPES that every non-null text of a column has, else string. One scan."""
    cols = [c for c in df.columns]
    flags = [F.min(F.when(F.col(f"`{c}`").isNotNull(), F.col(f"`{c}`").cast("string").try_cast(t).isNotNull())).alias(f"f{i}_{t}") for i, c in enumerate(cols) for t in TYPES]
    one = df.agg(*flags)

    def kind(i: int):
        out = F.lit("string")
        for t in reversed(TYPES):
            out = F.when(F.col(f"f{i}_{t}"), F.lit(t)).otherwise(out)
        return out

    return one.select(F.explode(F.array(*[F.struct(F.lit(c).alias("column_name"), kind(i).alias("inferred_type")) for i, c in enumerate(cols)])).alias("s")).select("s.*")


def inclusion_pairs(tables: dict[str, DataFrame], least: float = 1.0, bits: int = 16) -> DataFrame:
    """(child, parent, inclusion, parent_coverage, name_match) of column pairs where the parent is unique and holds at least `least` of the child's values.

    Each column is reduced to its distinct values once; pairs of columns meet over their values in one join, so no pair of columns is scanned by itself. Dense integer keys make many false pairs: name_match tells whether the names end alike.
    """
    values = None
    for t, df in tables.items():
        for c, kind in df.dtypes:
            if kind in ("int", "bigint", "string"):
                x = df.where(F.col(f"`{c}`").isNotNull()).groupBy(F.col(f"`{c}`").cast("string").alias("v")).agg(F.count("*").alias("n")).select(F.lit(f"{t}.{c}").alias("col"), F.lit("s" if kind == "string" else "i").alias("kind"), "v", "n")
                values = x if values is None else values.unionByName(x)
    values = written(values, "distinct-values")
    stats = written(values.groupBy("col").agg(F.count("*").alias("d"), F.max("n").alias("most")), "column-statistics")
    unique = values.join(F.broadcast(stats.where("most = 1").select("col")), "col")
    met = unique.select(F.col("col").alias("parent"), "kind", "v").join(values.select(F.col("col").alias("child"), "kind", "v"), ["kind", "v"]).where("child <> parent").groupBy("child", "parent").agg(F.count("*").alias("m"))
    c, p = stats.select(F.col("col").alias("child"), F.col("d").alias("dc")), stats.select(F.col("col").alias("parent"), F.col("d").alias("dp"))
    tail = lambda x: F.regexp_extract(x, r"([^._]+)$", 1)
    out = met.join(F.broadcast(c), "child").join(F.broadcast(p), "parent")
    return out.select("child", "parent", F.round(F.col("m") / F.col("dc"), 6).alias("inclusion"), F.round(F.col("m") / F.col("dp"), 6).alias("parent_coverage"), (tail(F.col("child")) == tail(F.col("parent"))).alias("name_match")).where(F.col("inclusion") >= least)
