"""WARC archives with revisit resolution (operator 5).

Headers alone (id, url, size, payload digest) are shuffled by digest to find, among equal payloads of at least
`least_bytes`, the record with the largest page id; the others become revisits of it. Payloads travel once,
by page id, so no hot payload gathers in a task. Archives get a gzip member for each record, headers made anew, a
payload only where the record is a response. Reading finds a revisit's payload size by joining it to the record it
refers to.

A null payload is empty; a null url is an empty target; a payload may be any bytes. Rows with equal page id and payload are records of their
own: the first of them, by url, is the response where that page id is the largest, the others revisit it; smaller ones are all responses, whose record ids
are then the same. A null page id
is smaller than any other, and its revisit is marked as such. A revisit whose response is in none of the archives read keeps its own
digest and has a null payload size.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib

from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_rows, read_table, saved, scratch

#: Fixed values of the format.
VERSION = b"WARC/1.1\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
NAMES = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")


def record_id(page_id: int | None) -> str:
    return f"<urn:uuid:{uuid.uuid5(NAMES, f'page:{page_id}')}>"


def record(headers: dict[str, str | int], block: bytes) -> bytes:
    """One record's bytes."""
    lines = "".join(f"{k}: {v}\r\n" for k, v in {**headers, "Content-Length": len(block)}.items())
    return VERSION + lines.encode("utf-8", "replace") + b"\r\n" + block + b"\r\n\r\n"


def parse(data: bytes) -> tuple[dict[str, str], bytes]:
    """Headers, by lower-case name, and block."""
    head, _, rest = data.partition(b"\r\n\r\n")
    lines = head.decode("utf-8", "replace").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    return headers, rest[:int(headers["content-length"])]


def members(stream, size: int = 1 << 20):
    """The gzip members of a file, one at a time."""
    unzip, parts, begun = zlib.decompressobj(31), [], False
    while data := stream.read(size):
        while data:
            parts.append(unzip.decompress(data))
            begun, data = True, b""
            if unzip.eof:
                yield b"".join(parts)
                data, unzip, parts, begun = unzip.unused_data, zlib.decompressobj(31), [], False
    if begun:
        raise EOFError("the archive ends within a record")


def headers(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html") -> DataFrame:
    """(page_id, url, payload, size, digest) with fixed names; nothing else of the table is read."""
    payload = F.coalesce(F.col(f"`{payload_col}`").cast("binary"), F.lit(b""))
    return pages.select(F.col(f"`{id_col}`").cast("long").alias("page_id"), F.coalesce(F.col(f"`{url_col}`").cast("string"), F.lit("")).alias("url"), payload.alias("payload"), F.octet_length(payload).cast("long").alias("size"), F.sha1(payload).alias("digest"))


def decide(rows: DataFrame, least_bytes: int = 1000) -> tuple[DataFrame, DataFrame]:
    """(page_id, digest, refers_to, refers_url) of what revisits another page, from headers only; and (page_id, digest, first_url) of rows that are there more than once, with the url of the first of them."""
    heads = rows.where(F.col("size") >= least_bytes).select("page_id", "url", "digest").groupBy("page_id", "digest").agg(F.min("url").alias("url"), F.count("*").alias("n"))
    heads = saved(heads, "headers")
    first = heads.groupBy("digest").agg(F.max("page_id").alias("refers_to"), F.max_by("url", "page_id").alias("refers_url"), F.count("*").alias("n")).where("n > 1").drop("n")
    revisits = heads.select("page_id", "digest").join(first.hint("merge"), "digest").where(~F.col("page_id").eqNullSafe(F.col("refers_to")))
    return revisits, heads.where("n > 1").select("page_id", "digest", F.col("url").alias("first_url"))


def write(pages: DataFrame, root: str, least_bytes: int = 1000, date: str = "1970-01-01T00:00:00Z", file_bytes: int = 1 << 30, level: int = 5, **cols) -> DataFrame:
    """Writes the archives under root; the manifest returned lists file, n_records, n_bytes."""
    rows = headers(pages, **cols)
    revisits, twice = decide(rows, least_bytes)

    def joined(rows, found, how):
        found = found.withColumnsRenamed({"page_id": "_p", "digest": "_d"}).hint("merge")
        return rows.join(found, rows.page_id.eqNullSafe(found["_p"]) & (rows.digest == found["_d"]), how)

    names = ("page_id", "url", "payload", "size", "digest", "refers_to", "refers_url")
    single = rows
    if not twice.isEmpty():  # repeated rows are counted where they lie, then made anew in order
        single = joined(rows, twice, "left_anti")
        counted = joined(rows, twice, "inner").groupBy("page_id", "url", "size", "digest", "first_url").agg(F.first("payload").alias("payload"), F.count("*").alias("n"))
        copies = counted.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("n")))).withColumn("again", (F.col("copy") > 1) | (F.col("url") != F.col("first_url")))
        copies = joined(copies, revisits, "left")
        to, to_url = F.when(F.col("_d").isNotNull(), F.col("refers_to")).otherwise(F.col("page_id")), F.when(F.col("_d").isNotNull(), F.col("refers_url")).otherwise(F.col("first_url"))
        copies = copies.withColumn("revisit", F.col("_d").isNotNull() | F.col("again")).withColumns({"refers_to": F.when(F.col("revisit"), to), "refers_url": F.when(F.col("revisit"), to_url)}).select(*names, "revisit")
    ready = joined(single, revisits, "left").select(*names, F.col("_d").isNotNull().alias("revisit"))
    ready = (ready.unionByName(copies) if single is not rows else ready).sortWithinPartitions("page_id", "digest")

    def run(batches):
        from pyspark import TaskContext

        store, base = pafs.FileSystem.from_uri(root)
        store.create_dir(base, recursive=True)
        part, k, out, name, n, held = TaskContext.get().partitionId(), 0, None, "", 0, 0
        zipped = lambda r: _zip(r, level)

        def close():
            out.close()
            store.move(name + ".part", name)
            return {"file": [name], "n_records": [n], "n_bytes": [held]}

        for b in batches:
            for page, url, body, size, digest, to, to_url, again in zip(*(b.column(i).to_pylist() for i in range(8))):
                if out is None:
                    name, n, held = f"{base}/pages-{part:06d}-{k:04d}-{uuid.uuid4().hex}.warc.gz", 0, 0
                    out = store.open_output_stream(name + ".part")
                    info = zipped(record({"WARC-Type": "warcinfo", "WARC-Record-ID": f"<urn:uuid:{uuid.uuid4()}>", "WARC-Date": date, "Content-Type": "application/warc-fields"}, b"format: WARC File Format 1.1\r\n"))
                    out.write(info)
                    held += len(info)
                common = {"WARC-Target-URI": " ".join(url.split()), "WARC-Date": date, "WARC-Payload-Digest": "sha1:" + base64.b32encode(bytes.fromhex(digest)).decode(), "X-Page-ID": "" if page is None else page, "Content-Type": "application/http;msgtype=response"}
                if again:
                    own = {"WARC-Type": "revisit", "WARC-Record-ID": f"<urn:uuid:{uuid.uuid4()}>", "WARC-Profile": PROFILE, "WARC-Refers-To": record_id(to), "WARC-Refers-To-Target-URI": " ".join((to_url or "").split()), "WARC-Refers-To-Date": date}
                    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
                else:
                    own = {"WARC-Type": "response", "WARC-Record-ID": record_id(page)}
                    data = body
                    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(data) + data
                data = zipped(record(own | common, block))
                out.write(data)
                n, held = n + 1, held + len(data)
                if held >= file_bytes:
                    yield close()
                    out, k = None, k + 1
        if out is not None:
            yield close()

    return saved(arrow_rows(ready, run, "file string, n_records long, n_bytes long"), "warc-manifest")


def _zip(data: bytes, level: int) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def read(manifest: DataFrame, root: str, payloads: bool = False) -> DataFrame:
    """A row for each response and revisit record: page_id, url, record_type, record_id, refers_id, size, digest (hexadecimal) and, if asked for, payload. A response's size and digest are those of the bytes read."""
    schema = "page_id long, url string, record_type string, record_id string, refers_id string, size long, digest string" + ", payload binary" * payloads
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches):
        store, _ = pafs.FileSystem.from_uri(root)
        for b in batches:
            for name in b.column(0).to_pylist():
                with store.open_input_stream(name, compression=None) as stream:
                    held, rows = 0, []
                    for data in members(stream):
                        h, block = parse(data)
                        kind = h["warc-type"]
                        if kind not in ("response", "revisit"):
                            continue
                        body = block.partition(b"\r\n\r\n")[2]
                        digest = hashlib.sha1(body).hexdigest()
                        told = base64.b32decode(h["warc-payload-digest"].partition(":")[2]).hex()
                        if kind == "response" and digest != told:
                            raise ValueError(f"{name}: the payload of {h['warc-record-id']} is not what its digest says")
                        rows.append((int(h["x-page-id"]) if h.get("x-page-id") else None, h.get("warc-target-uri"), kind, h["warc-record-id"], h.get("warc-refers-to"), len(body) if kind == "response" else None, told, body))
                        held += len(body) if payloads else 200
                        if held > 16 << 20:
                            yield dict(zip(names, map(list, zip(*rows))))
                            held, rows = 0, []
                    if rows:
                        yield dict(zip(names, map(list, zip(*rows))))

    files = manifest.select("file")
    return arrow_rows(files.repartition(max(1, files.sparkSession.sparkContext.defaultParallelism), "file"), run, schema)


def resolve(records: DataFrame) -> DataFrame:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to): revisits joined to the responses they refer to."""
    originals = records.where("record_type = 'response'").select(F.col("record_id").alias("refers_id"), F.col("page_id").alias("refers_to"), F.col("size").alias("payload_bytes")).dropDuplicates(["refers_id"])
    out = ("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
    plain = records.where("record_type = 'response'").select("page_id", F.col("size").alias("payload_bytes"), F.col("digest").alias("payload_digest"), "record_type", F.lit(None).cast("long").alias("refers_to"))
    return plain.select(*out).unionByName(records.where("record_type = 'revisit'").join(originals.hint("merge"), "refers_id", "left").withColumn("payload_digest", F.col("digest")).select(*out))


def rewrite(records: DataFrame, root: str, **how) -> DataFrame:
    """Archives read with their payloads (from any number of crawls) as deduplicated archives with fresh headers; returns the new manifest."""
    found = records.where("record_type = 'response'").select("record_id", "payload")
    revisits = records.where("record_type = 'revisit'").select("page_id", "url", "refers_id").join(found, F.col("refers_id") == F.col("record_id"), "left").select("page_id", "url", "payload")
    every = records.where("record_type = 'response'").select("page_id", "url", "payload").unionByName(revisits)
    return write(every, root, id_col="page_id", url_col="url", payload_col="payload", **how)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    root = scratch(spark, "warc")
    return resolve(read(write(read_table(spark, sf_dir, "pages"), root), root))


SQL = """
WITH p AS (
  SELECT page_id, octet_length(encode(coalesce(html, ''))) AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages
), f AS (
  SELECT payload_digest, max(page_id) AS first_id FROM p WHERE payload_bytes >= 1000 GROUP BY 1
)
SELECT page_id, CAST(payload_bytes AS BIGINT) AS payload_bytes, payload_digest,
  CASE WHEN first_id <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN first_id <> page_id THEN first_id END AS refers_to
FROM p LEFT JOIN (SELECT payload_digest AS d, first_id FROM f) ON d = payload_digest AND payload_bytes >= 1000
"""
