"""Size-tiered compaction of immutable shards with versioned manifests (operator 2).

A store is a folder with shards (Parquet files that never change) and manifests. A manifest is a small table that
lists the shards of one version with their rows, bytes and arrival. A version becomes visible when a small file with its number, which names
its manifest, comes to be: the file is made elsewhere and then linked or renamed to the number, which fails if the number is there.
The writer that was later reads the version of the first and commits again. Readers see the newest version and nothing else, so files of a failed
task or writer are never read. The file system has to offer a link or a rename that never replaces a file, as local ones and HDFS do.

Arrivals are appended as they come, many small shards each. Compaction puts shards into tiers by size, each
`fan_in` times the one before. A tier with `fan_in` shards or more is merged, in one job for up to `files_a_job` of them: the partitions
of their scan are put together into as many as make target-sized files, and each writes one. No row is shuffled. Shards over
half the target are left alone, so a merge at least halves the number of shards it takes and compaction ends. After a commit, shards that no kept version lists can be deleted.

Everything runs as DataFrame operations; rows keep all their columns, names and values as they came. An empty
arrival is an arrival with no shards. A null arrival is kept as null; it may be any whole number.
"""

from __future__ import annotations

import uuid
from math import floor, log

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read_table, scratch

MANIFEST = "file string, arrival int, tier int, n_rows long, n_bytes long"


class Conflict(RuntimeError):
    """Another writer committed the version first."""


class ShardStore:
    def __init__(self, spark: SparkSession, root: str, target_bytes: int = 128 << 20, fan_in: int = 4, least_bytes: int = 1 << 20, files_a_job: int = 10_000):
        self.spark, self.root, self.target, self.fan_in, self.least, self.files_a_job = spark, root, target_bytes, fan_in, least_bytes, files_a_job
        jvm = spark._jvm.org.apache.hadoop.fs
        self.path = jvm.Path
        self.fs = jvm.Path(root).getFileSystem(spark._jsc.hadoopConfiguration())

    def tier(self, n_bytes: int) -> int:
        return 0 if n_bytes <= self.least else 1 + floor(log(n_bytes / self.least, self.fan_in))

    def version(self) -> int:
        """The newest committed version; 0 is the empty store."""
        folder = self.path(f"{self.root}/versions")
        names = [s.getPath().getName() for s in self.fs.listStatus(folder)] if self.fs.exists(folder) else []
        return max((int(x[1:]) for x in names if x.startswith("v")), default=0)

    def named(self, version: int):
        return self.path(f"{self.root}/versions/v{version:09d}")

    def manifest_path(self, version: int) -> str:
        stream = self.fs.open(self.named(version))
        try:
            return f"{self.root}/manifests/{self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, 'UTF-8')}"
        finally:
            stream.close()

    def manifest(self, version: int | None = None) -> DataFrame:
        v = self.version() if version is None else version
        return self.spark.read.schema(MANIFEST).parquet(self.manifest_path(v)) if v else self.spark.createDataFrame([], MANIFEST)

    def commit(self, listed: DataFrame, base: int) -> int:
        """listed as the version after base, or Conflict. Of writers that commit the same number at once, one gets it."""
        name = uuid.uuid4().hex
        listed.coalesce(1).write.parquet(f"{self.root}/manifests/{name}")
        ready = self.path(f"{self.root}/versions/_{name}")
        stream = self.fs.create(ready, False)
        stream.write(bytearray(name.encode()))
        stream.close()
        try:
            self.claim(ready, self.named(base + 1))
        except Py4JJavaError as e:
            self.fs.delete(self.path(f"{self.root}/manifests/{name}"), True)
            if "AlreadyExists" not in e.java_exception.getClass().getName():
                raise
            raise Conflict(f"version {base + 1} is already there") from None
        finally:
            self.fs.delete(ready, False)
        return base + 1

    def claim(self, ready, final) -> None:
        """Gives the finished file its final name, unless there is one of that name. Local renames replace files, so a hard link does it there."""
        jvm, uri = self.spark._jvm, self.fs.makeQualified(final).toUri()
        if uri.getScheme() == "file":
            jvm.java.nio.file.Files.createLink(jvm.java.io.File(uri.getPath()).toPath(), jvm.java.io.File(ready.toUri().getPath()).toPath())
        else:
            context = jvm.org.apache.hadoop.fs.FileContext.getFileContext(uri, self.spark._jsc.hadoopConfiguration())
            none = self.spark.sparkContext._gateway.new_array(getattr(jvm.org.apache.hadoop.fs, "Options$Rename"), 0)
            context.rename(ready, final, none)

    def listed(self, folder: str, arrival, schema) -> DataFrame:
        """The manifest rows of the shards in a folder, from file metadata and row counts; reads no column."""
        rows = self.spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(folder).select(F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_size").alias("n_bytes"))
        tier = F.when(F.col("n_bytes") <= self.least, 0).otherwise(1 + F.floor(F.log(F.col("n_bytes") / self.least) / log(self.fan_in)))
        return rows.groupBy("file").agg(F.count("*").alias("n_rows"), F.max("n_bytes").alias("n_bytes")).select("file", arrival.try_cast("int").alias("arrival"), tier.cast("int").alias("tier"), "n_rows", "n_bytes")

    def append(self, arrivals: DataFrame, arrival: str, tries: int = 5) -> int:
        """Adds rows as one immutable shard for each task and value of the int column `arrival`, and commits them together. The column stays in the rows."""
        folder = f"{self.root}/shards/{uuid.uuid4().hex}"
        column = "arrival_of_shard"
        while column.lower() in {c.lower() for c in arrivals.columns}:
            column = "_" + column
        arrivals.withColumn(column, F.col(f"`{arrival}`")).write.partitionBy(column).parquet(folder)
        new = self.listed(folder, F.regexp_extract("file", column + r"=(-?\d+|__HIVE_DEFAULT_PARTITION__)/", 1), arrivals.schema)
        return self._retry(lambda base: self.manifest(base).unionByName(new), tries)

    def _retry(self, make, tries: int) -> int:
        for k in range(tries):
            base = self.version()
            try:
                return self.commit(make(base), base)
            except Conflict:
                if k == tries - 1:
                    raise
        raise AssertionError

    def compact(self) -> int | None:
        """Merges every tier that is due; the new version, or None if nothing was due."""
        base = self.version()
        now = self.manifest(base)
        due = now.where(F.col("n_bytes") < self.target / 2).groupBy("tier").agg(F.count("*").alias("n")).where(F.col("n") >= self.fan_in)
        merged = []
        for (tier,) in due.select("tier").orderBy("tier").collect():  # as many as a logarithm of the sizes
            files: list[str] = []
            size = 0
            for row in now.where((F.col("tier") == tier) & (F.col("n_bytes") < self.target / 2)).select("file", "n_bytes").orderBy("n_bytes", "file").toLocalIterator():
                files.append(row.file)
                size += row.n_bytes
                if len(files) == self.files_a_job:
                    merged.append((files, self._merge(files, size)))
                    files, size = [], 0
            if len(files) > 1:
                merged.append((files, self._merge(files, size)))
        if not merged:
            return None
        new = self.spark.createDataFrame([], MANIFEST)
        for _, (folder, schema) in merged:
            new = new.unionByName(self.listed(folder, F.lit(None), schema))
        gone = self.spark.createDataFrame([(f,) for files, _ in merged for f in files], "file string")
        return self._retry(lambda b: self.manifest(b).join(gone, "file", "left_anti").unionByName(new), 5)

    def _merge(self, files: list[str], n_bytes: int):
        """One job: the scan's partitions are put together, without a shuffle, into as many as there are target-sized shards in the files."""
        folder = f"{self.root}/shards/{uuid.uuid4().hex}"
        rows = self.spark.read.parquet(*files)
        rows.coalesce(max(1, -(-n_bytes // self.target))).write.parquet(folder)
        return folder, rows.schema

    def vacuum(self, keep: int = 1) -> int:
        """Deletes manifests before the last `keep` and the shards that only they list; the number of shards deleted."""
        last = self.version()
        old = [v for v in range(1, last - keep + 1) if self.fs.exists(self.named(v))]
        if not old:
            return 0
        live = self.manifest(last).select("file")
        for v in range(max(1, last - keep + 1), last):
            live = live.union(self.manifest(v).select("file"))
        dead = self.manifest(old[0]).select("file")
        for v in old[1:]:
            dead = dead.union(self.manifest(v).select("file"))
        n = 0
        for row in dead.distinct().join(live.distinct(), "file", "left_anti").toLocalIterator():
            n += self.fs.delete(self.path(row.file), False)
        for v in old:
            self.fs.delete(self.path(self.manifest_path(v)), True)
            self.fs.delete(self.named(v), False)
        return n

    def read(self, version: int | None = None, schema=None) -> DataFrame:
        """The rows of a version."""
        files = [r.file for r in self.manifest(version).select("file").orderBy("file").toLocalIterator()]
        if not files:
            return self.spark.createDataFrame([], schema) if schema is not None else self.spark.createDataFrame([], "doc_id long")
        return self.spark.read.parquet(*files)


def query(spark: SparkSession, sf_dir: str, arrivals: int = 8) -> DataFrame:
    """Documents arrive in batches by doc_id, are appended, compacted until no tier is due, and read from the last version."""
    docs = read_table(spark, sf_dir, "documents")
    arrival = F.coalesce(F.pmod(F.floor(F.col("doc_id") / 100), F.lit(arrivals)), F.lit(0)).cast("int")
    store = ShardStore(spark, scratch(spark, "shards"))
    store.append(docs.withColumn("arrival", arrival), "arrival")
    while store.compact() is not None:
        store.vacuum()
    text = F.coalesce("text", F.lit(""))
    return store.read(schema=docs.withColumn("arrival", arrival).schema).select("doc_id", "arrival", "lang", "source", F.octet_length(text).cast("long").alias("text_bytes"), F.md5(text).alias("text_md5"))


SQL = """
SELECT doc_id, CAST(coalesce((doc_id // 100) % 8, 0) AS INTEGER) AS arrival, lang, source,
  CAST(octet_length(encode(coalesce(text, ''))) AS BIGINT) AS text_bytes, md5(coalesce(text, '')) AS text_md5
FROM documents
"""
