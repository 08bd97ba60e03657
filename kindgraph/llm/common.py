"""What the training-data operators share: rows in and out of Arrow, and the shared folder."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from kindgraph import ship
from kindgraph.graph import scratch

#: Upper-case and lower-case ASCII letters, for lower-casing A-Z alone.
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: White space that separates words, as a Java and RE2 character class.
BLANK = r"[\x20\x09-\x0D]+"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1000) -> Iterator[None]:
    """Within it, jobs send at most `rows` rows at a time to Python: texts are long, and a batch is held twice on either side. The session's own value holds again afterwards."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    own = spark.conf.get(name)
    if 0 < int(own) <= rows:
        yield
        return
    spark.conf.set(name, str(rows))
    try:
        yield
    finally:
        spark.conf.set(name, own)


def saved(df: DataFrame, what: str, **options) -> DataFrame:
    """df as a table written in the shared folder and read again: its lineage ends there, so lost executors cost nothing already written."""
    spark, path = df.sparkSession, scratch(df.sparkSession, what)
    with small_batches(spark):
        df.write.parquet(path, **options)
    return spark.read.schema(df.schema).parquet(path)


def give_back() -> None:
    """Freed memory of this process goes back to the system: Arrow's, and that of the C library if it is glibc. Python workers live on from stage to stage, and what they keep counts as the executor's."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a path on whatever file system Spark has it."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names that no column of df has, whatever its case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for n in names:
        while n.lower() in taken:
            n = "_" + n
        taken.add(n.lower())
        out.append(n)
    return out


def arrow_rows(df: DataFrame, fn: Callable[[Iterator[pa.RecordBatch]], Iterator[dict]], schema: str | StructType) -> DataFrame:
    """mapInArrow where fn yields a dict of Python lists or Arrow arrays for each batch it wants to send. fn gets batches of a few MB, so what it makes of one stays small too."""
    ship(df.sparkSession)
    if isinstance(schema, str):
        schema = StructType.fromDDL(schema)
    arrow = to_arrow_schema(schema)

    def run(batches):
        for out in fn(small(batches)):
            give_back()
            yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x, t) for x, t in zip((out[f.name] for f in arrow), arrow.types)], schema=arrow)

    return df.mapInArrow(run, schema)


def by_scan_partition(nodes: DataFrame, what: str, node: str = "node") -> str:
    """Writes rows whose `node` is a row number of monotonically_increasing_id as a folder for each scan partition it numbers, without a shuffle of what is numbered; returns the path. A null node is left out."""
    path = scratch(nodes.sparkSession, what)
    with small_batches(nodes.sparkSession):
        nodes.where(F.col(node).isNotNull()).withColumn("part", F.shiftright(node, 33)).repartition("part").write.partitionBy("part").parquet(path)
    return path


def of_part(path: str, part: int, columns: list[str]) -> pa.Table | None:
    """Those rows of by_scan_partition's folder that belong to a scan partition, or None."""
    import pyarrow.dataset as ds
    from pyarrow import fs

    store, base = fs.FileSystem.from_uri(f"{path}/part={part}")
    if store.get_file_info(base).type != fs.FileType.Directory:
        return None
    return ds.dataset(base, filesystem=store, format="parquet").to_table(columns=columns, use_threads=False)  # threads keep memory of their own


def chosen_of(batches: Iterator[pa.RecordBatch], path: str, at: int, copies: str | None = None) -> Iterator[pa.RecordBatch]:
    """Of a scan task's batches the rows whose number, in column `at`, is in by_scan_partition's folder; or each as often as its column `copies` says."""
    columns = ["node"] + ([copies] if copies else [])
    part, wanted, times = None, None, None
    for b in batches:
        ids = b.column(at).to_numpy()
        if not len(ids):
            continue
        if ids[0] >> 33 != part:
            part = int(ids[0] >> 33)
            t = of_part(path, part, columns)
            wanted = t["node"].to_numpy() if t is not None else ids[:0]
            order = np.argsort(wanted, kind="stable")
            wanted, times = wanted[order], t[copies].to_numpy()[order] if copies and t is not None else None
        place = np.searchsorted(wanted, ids)
        hit = np.flatnonzero((place < len(wanted)) & (wanted[np.minimum(place, len(wanted) - 1)] == ids)) if len(wanted) else place[:0]
        if copies:
            for i in range(0, len(hit), 64):  # a row may be there many times
                yield b.take(pa.array(np.repeat(hit[i:i + 64], times[place[hit[i:i + 64]]])))
        else:
            yield b.take(pa.array(hit))
        give_back()


def picked(rows: DataFrame, key: str, chosen: DataFrame, copies: str | None = None) -> DataFrame:
    """The rows whose `key` is in chosen (node, distinct), or each as often as chosen's column `copies` says, with all their columns.

    rows are numbered by monotonically_increasing_id in column key over a written table's scan. Each scan task reads the numbers of its own rows, so no row is shuffled and nothing is broadcast.
    """
    path = by_scan_partition(chosen.select("node", *([copies] if copies else [])), "chosen")
    at = rows.columns.index(key)
    ship(rows.sparkSession)
    return rows.mapInArrow(lambda batches: chosen_of(batches, path, at, copies), rows.schema)


def small(batches: Iterator[pa.RecordBatch], most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of about `most` bytes, each of one row at least."""
    for b in batches:
        n = max(1, int(b.num_rows * most / max(b.nbytes, most)))
        for i in range(0, b.num_rows, n):
            yield b.slice(i, n)


def utf8(column: pa.Array) -> list[bytes]:
    """Texts as UTF-8 bytes; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return [x or b"" for x in column.cast(pa.binary() if pa.types.is_string(column.type) else pa.large_binary()).to_pylist()]


def two(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Only id and text, by fixed names; every other column, whatever it is called, stays at the scan."""
    return docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{text_col}`").cast("string").alias("text"))


def words_of(text):
    """The array of a text's words as a column, for operators that stay in the JVM; null has none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), BLANK), lambda w: w != "")
