"""Byte-level BPE over overlapping chunks (operator 10).

A text of up to `chunk` characters is one chunk. A longer one is cut into chunks that overlap by
`overlap` characters, which are pre-tokenised apart from each other, in different tasks. A matcher that
starts at any boundary of the true pre-tokens goes on as the matcher of the whole text does, as the
pattern looks at nothing before its start. So two neighbours are stitched at the first position where both
have a boundary; from there on the right one is used. What touches the end of a chunk is not trusted, as
the text cut off could have changed it. Where two neighbours have no such position in their overlap, the left
matcher goes on over the following text until they meet. The pieces between the seams are then encoded,
again in parallel, and the ids joined in order.

Null and empty texts have no ids. Ids repeat for repeated rows. Other columns are left alone.
"""

from __future__ import annotations

import base64
import hashlib
from bisect import bisect_left
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, read_table, two


@lru_cache(8)
def codec(path: str, pattern: str):
    """tiktoken's encoder for a file of ranks, and the bytes of each id."""
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    table = [b""] * (max(ranks.values(), default=-1) + 1)
    for piece, i in ranks.items():
        table[i] = piece
    return tiktoken.Encoding(path, pat_str=pattern, mergeable_ranks=ranks, special_tokens={}), table


@lru_cache(8)
def matcher(pattern: str):
    import regex

    return regex.compile(pattern)


def ends_of(pattern: str, text: str, start: int = 0, whole: bool = True) -> list[int]:
    """Where pre-tokens of text[start:] end that can be seams.

    Unless the text is whole, the last two are left out: one touches the cut, one may have looked ahead to it.
    Ends after white space are left out too: the pattern looks ahead only from white space, so a piece that ends with any other character has the same pre-tokens alone as within the text.
    """
    ends = [m.end() for m in matcher(pattern).finditer(text, start)]
    if not whole:
        while ends and ends[-1] >= len(text):
            ends.pop()
        ends = ends[:-1]
    return [e for e in ends if not text[e - 1].isspace()]


def seams(pattern: str, chunks: list[tuple[int, str]], ends: list[list[int]]) -> list[int]:
    """Positions at which pieces begin, one for each chunk: chunks are (offset, text), ends their pre-tokens' ends from each chunk's start."""
    out, at = [0], 0
    truth = [chunks[0][0] + e for e in ends[0]]
    for k in range(1, len(chunks)):
        base, _ = chunks[k]
        right = {base + e for e in ends[k]} | {base}
        last = k == len(chunks) - 1
        at = next((p for p in truth[bisect_left(truth, base):] if p in right and p >= out[-1]), -1)
        reach = k
        begin = truth[-1] if truth else out[-1]
        while at < 0:  # go on from the last true boundary over the texts that follow
            origin = chunks[0][0]
            text = joined(chunks, begin, min(reach + 1, len(chunks)))
            grown = [begin + e for e in ends_of(pattern, text, 0, reach + 1 >= len(chunks))]
            truth += [p for p in grown if not truth or p > truth[-1]]
            at = next((p for p in truth[bisect_left(truth, base):] if p in right and p >= out[-1]), -1)
            if at < 0 and reach + 1 >= len(chunks):
                at = chunks[-1][0] + len(chunks[-1][1])
            reach += 1
            assert origin == 0
        out.append(at)
        if at in right:
            truth = [base + e for e in ends[k] if base + e >= at]
        if last:
            break
    return out


def joined(chunks: list[tuple[int, str]], start: int, stop: int) -> str:
    """The text from position start to the end of chunk stop - 1."""
    parts, at = [], start
    for base, text in chunks[:stop]:
        if base + len(text) > at:
            parts.append(text[at - base:])
            at = base + len(text)
    return "".join(parts)


def encode_text(text: str, path: str, pattern: str, chunk: int = 32768, overlap: int = 256) -> list[int]:
    """One text's ids on one machine, by the same chunks and seams."""
    encoding, _ = codec(path, pattern)
    if len(text) <= chunk:
        return encoding.encode_ordinary(text)
    chunks = [(s, text[s:s + chunk + overlap]) for s in range(0, len(text), chunk)]
    cuts = seams(pattern, chunks, [ends_of(pattern, t, 0, s + len(t) == len(text)) for s, t in chunks]) + [len(text)]
    out: list[int] = []
    for a, b in zip(cuts, cuts[1:]):
        out += encoding.encode_ordinary(text[a:b]) if b > a else []
    return out


def id_lists(lists) -> pa.Array:
    """Lists of ids as an Arrow array, four bytes an id."""
    parts = [np.array(x, np.int32) for x in lists]
    at = np.concatenate([[0], np.cumsum([len(x) for x in parts])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(parts) if parts else np.empty(0, np.int32)))


def each(column: pa.Array):
    """The lists of such an array, one at a time; null is empty."""
    values = column.values.to_numpy()
    for a, b in zip(at := column.offsets.to_pylist(), at[1:]):
        yield values[a:b].tolist()


def encode(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", chunk: int = 32768, overlap: int = 256) -> DataFrame:
    """(doc_id, ids): the ids of every whole text. Texts over `chunk` characters are spread over tasks as chunks."""
    rows = two(docs, id_col, text_col).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))

    def short(batches):
        encoding, _ = codec(path, pattern)
        for b in batches:
            yield {"doc_id": b.column(0), "ids": id_lists(encoding.encode_ordinary(t) for t in b.column(1).to_pylist())}

    long = rows.where(F.length("text") > chunk).withColumn("row", F.monotonically_increasing_id())
    begin = F.explode(F.sequence(F.lit(0), F.length("text") - 1, F.lit(chunk))).alias("base")
    pieces = long.select("row", "doc_id", "text", F.length("text").alias("size"), begin).select("row", "doc_id", "size", "base", F.expr(f"substring(text, base + 1, {chunk + overlap})").alias("part")).repartition("row", "base")

    def bounds(batches):
        for b in batches:
            row, doc, size, base, part = (b.column(i) for i in range(5))
            ends = [ends_of(pattern, t, 0, s + len(t) == n) for s, t, n in zip(base.to_pylist(), part.to_pylist(), size.to_pylist())]
            yield {"row": row, "doc_id": doc, "base": base, "part": part, "ends": ends}

    found = arrow_rows(pieces, bounds, "row long, doc_id long, base int, part string, ends array<int>")

    def stitch(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        got = sorted(zip(table["base"].to_pylist(), table["part"].to_pylist(), table["ends"].to_pylist()))
        chunks = [(s, t) for s, t, _ in got]
        cuts = seams(pattern, chunks, [e for _, _, e in got]) + [chunks[-1][0] + len(chunks[-1][1])]
        texts = [piece(chunks, k, a, b) for k, (a, b) in enumerate(zip(cuts, cuts[1:]))]
        n = len(texts)
        return pa.table({"row": [key[0].as_py()] * n, "doc_id": pa.array(table["doc_id"].to_pylist()[:1] * n, pa.int64()), "base": pa.array(range(n), pa.int32()), "part": texts})

    cut = found.groupBy("row").applyInArrow(stitch, "row long, doc_id long, base int, part string").repartition("row", "base")

    def pieces_ids(batches):
        encoding, _ = codec(path, pattern)
        for b in batches:
            yield {"row": b.column(0), "doc_id": b.column(1), "base": b.column(2), "ids": id_lists(encoding.encode_ordinary(t) for t in b.column(3).to_pylist())}

    parts = arrow_rows(cut, pieces_ids, "row long, doc_id long, base int, ids array<int>")
    whole = parts.groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.sort_array(F.collect_list(F.struct("base", "ids"))).alias("p")).select("doc_id", F.flatten("p.ids").alias("ids"))
    return arrow_rows(rows.where(F.length("text") <= chunk), short, "doc_id long, ids array<int>").unionByName(whole)


def piece(chunks: list[tuple[int, str]], k: int, a: int, b: int) -> str:
    """Text between two positions, the first of which lies in chunk k or before."""
    while k and chunks[k][0] > a:
        k -= 1
    parts = []
    while a < b:
        base, text = chunks[k]
        got = text[a - base:b - base]
        parts.append(got)
        a += len(got)
        k += 1
    return "".join(parts)


def decode(encoded: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, ids, raw): the bytes of the ids, joined; null ids give empty bytes."""

    def run(batches):
        _, table = codec(path, pattern)
        for b in batches:
            yield {"doc_id": b.column(0), "ids": b.column(1), "raw": [b"".join(map(table.__getitem__, ids)) for ids in each(b.column(1))]}

    return arrow_rows(encoded.select("doc_id", "ids"), run, "doc_id long, ids array<int>, raw binary")


def digests(docs: DataFrame, path: str, pattern: str, **how) -> DataFrame:
    """One row for each document: number of ids, digests of the ids as decimal text and of the decoded bytes."""

    def run(batches):
        _, table = codec(path, pattern)
        names = [str(i) for i in range(len(table))]
        for b in batches:
            out = {"doc_id": b.column(0), "n_tokens": [], "ids_sha256": [], "decoded_sha256": []}
            for ids in each(b.column(1)):
                out["n_tokens"].append(len(ids))
                out["ids_sha256"].append(hashlib.sha256(" ".join(map(names.__getitem__, ids)).encode()).hexdigest())
                out["decoded_sha256"].append(hashlib.sha256(b"".join(map(table.__getitem__, ids))).hexdigest())
            yield out

    return arrow_rows(encode(docs, path, pattern, **how), run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def query(spark, sf_dir: str) -> DataFrame:
    from kindgraph import _tokenizer_assets as P

    return digests(read_table(spark, sf_dir, "documents"), P.path("byte_bpe_50k.tiktoken"), P.PATTERN)
