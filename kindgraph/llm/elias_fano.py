"""Token ids in binary files with Elias-Fano document boundaries (operator 4).

A file holds the ids of its documents, one after another, as little-endian unsigned 16- or 32-bit numbers, and
the n + 1 offsets at which documents begin and the last ends. An offset's low bits go into a packed array, its
high part as the gap-coded ones of a bit vector: about 2 + log2(ids / documents) bits for each document. One
position in every `STEP` ones is sampled, so select(k) reads one sample and a short run of the vector, and a run of documents
is read between two samples. Document ids ascend within a file, so they are held in the same form, as distances from the first.

Files are written by the tasks that hold a range of document ids, under a name of their own, and renamed when
whole; only what the returned manifest lists is part of the data set, so a task that runs twice leaves one
listed file. A manifest has a row for each file, with the number of ids before it, and none for documents.

Null texts have no ids but the end id. Rows with equal document ids stay next to each other in the order of
their texts; null document ids come first.
"""

from __future__ import annotations

import gc
import json
import struct
import uuid
import zlib
from array import array
from functools import lru_cache

import numpy as np
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import arrow_rows, read_table, saved, scratch, two, utf8

#: Fixed values of the file format.
MAGIC, HEAD, PART, STEP = b"KGEF0002", struct.Struct("<8sQQIQq"), struct.Struct("<QIQQQ"), 256


class Boundaries:
    """Non-decreasing offsets in Elias-Fano form; get(k) reads one, run(i, j) those from i to before j."""

    def __init__(self, n: int, low_bits: int, low: np.ndarray, high: np.ndarray, samples: np.ndarray):
        self.n, self.low_bits, self.low, self.high, self.samples = n, low_bits, low, high, samples

    @classmethod
    def of(cls, offsets: np.ndarray) -> Boundaries:
        offsets = np.asarray(offsets, np.uint64)
        n, top = len(offsets), int(offsets[-1]) if len(offsets) else 0
        bits = max(0, (top // max(n, 1)).bit_length() - 1)
        low = (offsets[:, None] >> np.arange(bits, dtype=np.uint64) & np.uint64(1)).astype(np.uint8).ravel()
        at = (offsets >> np.uint64(bits)).astype(np.int64) + np.arange(n)
        high = np.zeros(int(at[-1]) + 1 if n else 0, np.uint8)
        high[at] = 1
        return cls(n, bits, np.packbits(low, bitorder="little"), np.packbits(high, bitorder="little"), at[::STEP].astype("<u8"))

    def select(self, k: int) -> int:
        """The position of the k-th one: a sample, then bytes from there on."""
        at = int(self.samples[k // STEP])
        need, byte = k % STEP, at >> 3
        window = np.unpackbits(self.high[byte:byte + 1], bitorder="little")
        window[:at & 7] = 0
        seen, base = int(window.sum()), byte
        while seen <= need:
            base += 1
            window = np.unpackbits(self.high[base:base + 64], bitorder="little")
            ones = int(window.sum())
            if seen + ones > need:
                return base * 8 + int(np.flatnonzero(window)[need - seen])
            seen += ones
            base += 63
        return base * 8 + int(np.flatnonzero(window)[need])

    def get(self, k: int) -> int:
        high, bits = self.select(k) - k, self.low_bits
        first = k * bits
        raw = int.from_bytes(self.low[first >> 3:(first + bits + 7 >> 3) + 1].tobytes(), "little")
        return high << bits | raw >> (first & 7) & (1 << bits) - 1

    def run(self, i: int, j: int) -> np.ndarray:
        """Offsets i to j - 1, from the bits between the samples around them."""
        j = min(j, self.n)
        if i >= j:
            return np.zeros(0, np.int64)
        first, after = i // STEP, -(-j // STEP)
        begin, end = int(self.samples[first]), int(self.samples[after]) if after < len(self.samples) else 8 * len(self.high)
        bits = np.unpackbits(self.high[begin >> 3:-(-end // 8)], bitorder="little")
        bits[:begin & 7] = 0
        ones = np.flatnonzero(bits)[i - first * STEP:j - first * STEP] + (begin & ~7)
        at, width = i * self.low_bits, self.low_bits
        low = np.unpackbits(self.low[at >> 3:-(-j * width // 8)], bitorder="little")[at & 7:(at & 7) + (j - i) * width].reshape(j - i, width)
        return ((ones - np.arange(i, j)) << width) + (low.astype(np.int64) << np.arange(width)).sum(axis=1, dtype=np.int64)

    def dump(self) -> bytes:
        return PART.pack(self.n, self.low_bits, len(self.low), len(self.high), len(self.samples)) + self.low.tobytes() + self.high.tobytes() + self.samples.tobytes()

    @classmethod
    def load(cls, data: memoryview, at: int) -> tuple[Boundaries, int]:
        """The offsets that a dump at a place of data holds, and the place after it."""
        n, bits, low, high, samples = PART.unpack_from(data, at)
        at += PART.size
        parts = []
        for size, kind in ((low, np.uint8), (high, np.uint8), (samples * 8, np.dtype("<u8"))):
            parts.append(np.frombuffer(data[at:at + size], kind))
            at += size
        return cls(n, bits, *parts), at


def pack(counts: list[int], width: int, names: list[int | None] | None = None) -> bytes:
    """Header, boundaries and names of documents with so many ids each; the ids follow. names: nulls first, then ascending; by default 0, 1, ..."""
    names = list(range(len(counts))) if names is None else names
    known = [x for x in names if x is not None]
    first = known[0] if known else 0
    bounds = Boundaries.of(np.concatenate([[0], np.cumsum(counts, dtype=np.int64)]))
    return HEAD.pack(MAGIC, len(counts), int(sum(counts)), width, len(names) - len(known), first) + bounds.dump() + Boundaries.of(np.array([x - first for x in known], np.uint64)).dump()


class Reader:
    """A file's documents by number."""

    def __init__(self, data):
        self.data = memoryview(data)
        magic, self.n, self.total, self.width, self.nulls, self.first = HEAD.unpack_from(self.data)
        if magic != MAGIC:
            raise ValueError("not a file of ids")
        self.bounds, at = Boundaries.load(self.data, HEAD.size)
        self.names, at = Boundaries.load(self.data, at)
        self.ids = np.frombuffer(self.data[at:at + self.total * self.width], f"<u{self.width}")

    def document(self, k: int) -> np.ndarray:
        return self.ids[self.bounds.get(k):self.bounds.get(k + 1)]

    def name(self, k: int) -> int | None:
        return None if k < self.nulls else self.first + self.names.get(k - self.nulls)

    def name_run(self, i: int, j: int) -> list[int | None]:
        none = max(0, min(j, self.nulls) - i)
        with np.errstate(over="ignore"):
            known = self.names.run(max(i - self.nulls, 0), max(j - self.nulls, 0)) + np.int64(self.first)
        return [None] * none + known.tolist()


def _bytes_to_letters() -> list[str]:
    """The letter that stands for each byte in byte-level vocabularies: printable ones for themselves, the rest from U+0100 on."""
    printable = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = iter(range(256, 512))
    return [chr(b) if b in printable else chr(next(rest)) for b in range(256)]


class Recent(dict):
    """Values made on demand; of two generations of up to `most` keys the older is dropped, so what is in use stays."""

    def __init__(self, make, most: int):
        self.make, self.most, self.older = make, most, {}

    def __missing__(self, key):
        out = self.older.get(key)
        if out is None:
            out = self.make(key)
        if len(self) >= self.most:
            self.older = dict(self)
            self.clear()
        self[key] = out
        return out


class WordEncoder:
    """Ids of words between white space, as little-endian bytes of the file's width; those of words in use are kept.

    A text with the content of an added token, which the library finds before all else, takes the library's way as a whole, and so does every text if the tokenizer's steps are not those of `steps`. Those work
    within words, so a text's ids are its words' ids joined. Words of ASCII and Latin letters take the steps here, with the splitting pattern of the file, and then the library's BPE model; any other word takes the library's whole way.
    """

    #: The steps known here: normal form, white space to one space, lower case; matches of a pattern; byte letters.
    steps = ["NFC", "Replace", "Lowercase", "Split", "ByteLevel"]

    def __init__(self, path: str, width: int, most: int = 300_000):
        import regex
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model, self.width, self.kind = self.tokenizer.model, width, "H" if width == 2 else "I"
        self.words, self.pieces = Recent(self.word, most), Recent(self.piece, most)
        whole = json.loads(self.tokenizer.to_str())
        split, replace, shape = self._parts(whole)
        self.by_word = shape == self.steps and split.get("behavior") == "Removed" and split.get("invert") and "Regex" in split.get("pattern", {}) and replace == ({"Regex": r"\s+"}, " ") and whole["post_processor"] is None
        self.split = regex.compile(split["pattern"]["Regex"]) if self.by_word else None
        self.plain = regex.compile(r"[\x21-\x7EÀ-įĲ-ɏ]+")
        self.letters = _bytes_to_letters()
        added = self.tokenizer.get_added_tokens_decoder().values()
        self.by_word = self.by_word and not any(t.normalized or t.lstrip or t.rstrip or t.single_word for t in added)
        self.added = [t.content.encode() for t in added]

    @staticmethod
    def _parts(whole: dict) -> tuple[dict, tuple, list[str]]:
        """The splitting step, what white space is replaced by, and the kinds of all steps."""
        flat = [y for x, of in ((whole["normalizer"], "normalizers"), (whole["pre_tokenizer"], "pretokenizers")) if x for y in x.get(of, [x])]
        find = lambda kind: next((x for x in flat if x["type"] == kind), {})
        plain = {"add_prefix_space": False, "use_regex": False}
        shape = [x["type"] for x in flat]
        if any(find("ByteLevel").get(k) != v for k, v in plain.items()) or whole["model"]["type"] != "BPE":
            shape = []
        return find("Split"), (find("Replace").get("pattern"), find("Replace").get("content")), shape

    def library(self, text: bytes) -> bytes:
        return array(self.kind, self.tokenizer.encode(text.decode("utf-8"), add_special_tokens=False).ids).tobytes()

    def word(self, word: bytes) -> bytes:
        if word.isalpha():  # ASCII letters are one piece
            return self.pieces[word.lower().decode()]
        text = word.decode("utf-8")
        if self.plain.fullmatch(text) is None:
            return self.library(word)
        return b"".join(map(self.pieces.__getitem__, self.split.findall(text.lower())))

    def piece(self, piece: str) -> bytes:
        letters = piece if piece.isascii() else "".join(self.letters[b] for b in piece.encode())
        return array(self.kind, [t.id for t in self.model.tokenize(letters)]).tobytes()

    def encode(self, text: bytes) -> bytes:
        if not self.by_word or any(x in text for x in self.added):
            return self.library(text)
        return b"".join(map(self.words.__getitem__, text.split()))


@lru_cache(2)
def word_encoder(path: str, width: int) -> WordEncoder:
    return WordEncoder(path, width)


def ranged(rows: DataFrame, key: str, files: int) -> DataFrame:
    """rows dealt into ranges of key, in order; the cuts come from the key column alone, so the scan for them reads no text."""
    cuts = rows.approxQuantile(key, [i / files for i in range(1, files)], 0.2 / files) if files > 1 else []
    cuts = sorted(set(cuts))
    part = sum((F.when(F.col(key) > c, 1).otherwise(0) for c in cuts), F.lit(0)) if len(cuts) < 64 else F.size(F.filter(F.lit(cuts), lambda c: c < F.col(key)))
    return rows.repartitionById(len(cuts) + 1, F.coalesce(part, F.lit(0)).cast("int")).sortWithinPartitions(F.asc_nulls_first(key), "text")


def write(docs: DataFrame, path: str, root: str, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", files: int | None = None, width: int | None = None, block_bytes: int = 16 << 20, block_docs: int = 1 << 17) -> DataFrame:
    """Writes the ids under root and returns the manifest: file, part, block, n_docs, n_ids, start (ids in the files before it), in order.

    files: ranges to deal documents into, one task each; by default the scan's number of partitions. A task begins a new file after `block_bytes` of ids or `block_docs` documents, so its memory is bounded.
    """
    from tokenizers import Tokenizer

    spark = docs.sparkSession
    width = width or (2 if max(Tokenizer.from_file(path).get_vocab_size() - 1, end_id) < 65536 else 4)
    rows = two(docs, id_col, text_col)
    files = files or max(1, rows.select("doc_id").rdd.getNumPartitions())
    end = int(end_id).to_bytes(width, "little")

    def run(batches):
        gc.set_threshold(200_000, 50, 50)  # encoding makes many small objects and no cycles
        encoder = word_encoder(path, width)
        store, base = pafs.FileSystem.from_uri(root)
        store.create_dir(base, recursive=True)
        ids, names, held, k = [], [], 0, 0
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()

        def flush():
            nonlocal ids, names, held, k
            counts = [len(x) // width for x in ids]
            name = f"{base}/ids-{part:06d}-{k:04d}-{uuid.uuid4().hex}.kgef"
            with store.open_output_stream(name + ".part") as out:
                out.write(pack(counts, width, names))
                for x in ids:
                    out.write(x)
            store.move(name + ".part", name)
            row = {"part": [part], "block": [k], "file": [name], "n_docs": [len(ids)], "n_ids": [sum(counts)]}
            ids, names, held, k = [], [], 0, k + 1
            return row

        for b in batches:
            for doc, text in zip(b.column(0).to_pylist(), utf8(b.column(1))):
                ids.append(encoder.encode(text) + end)
                names.append(doc)
                held += len(ids[-1])
                if held >= block_bytes or len(ids) >= block_docs:
                    yield flush()
        if ids:
            yield flush()

    listed = saved(arrow_rows(ranged(rows, "doc_id", files), run, "part int, block int, file string, n_docs long, n_ids long"), "ids-manifest")
    before = lambda w: F.coalesce(F.sum("n_ids").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    parts = listed.groupBy("part").agg(F.sum("n_ids").alias("n_ids")).select("part", before(Window.orderBy("part")).alias("of_parts"))  # one row for each task
    within = listed.withColumn("in_part", before(Window.partitionBy("part").orderBy("block")))
    return within.join(parts, "part").withColumn("start", F.col("of_parts") + F.col("in_part")).drop("of_parts", "in_part")


def read(manifest: DataFrame, root: str, value=lambda ids: ids.astype("<u4").tobytes(), name: str = "ids", kind: str = "binary", run_docs: int = 2 * STEP) -> DataFrame:
    """(doc_id, start, n_tokens, ids): every document of the files a manifest lists, ids widened to 32 bits; or, in place of ids, what value makes of a document's ids. Boundaries and names are selected for `run_docs` documents at a time."""

    def run(batches):
        store, _ = pafs.FileSystem.from_uri(root)
        for b in batches:
            for file, start in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                with store.open_input_file(file) as f:
                    r = Reader(f.read_buffer())
                for i in range(0, r.n, run_docs):
                    j = min(i + run_docs, r.n)
                    at = r.bounds.run(i, j + 1)
                    yield {"doc_id": r.name_run(i, j), "start": start + at[:-1], "n_tokens": np.diff(at), name: [value(r.ids[x:y]) for x, y in zip(at[:-1], at[1:])]}

    parts = manifest.select("file", "start")
    return arrow_rows(parts.repartition(max(1, parts.sparkSession.sparkContext.defaultParallelism), "file"), run, f"doc_id long, start long, n_tokens long, {name} {kind}")


def digests(docs: DataFrame, path: str, root: str | None = None, **how) -> DataFrame:
    """Writes documents and reads them back: start, number of ids and their checksum."""
    root = root or scratch(docs.sparkSession, "ids")
    return read(write(docs, path, root, **how), root, lambda ids: zlib.crc32(ids.astype("<u4").tobytes()), "ids_crc32", "long")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from kindgraph import _tokenizer_assets as P

    return digests(read_table(spark, sf_dir, "documents"), P.path("word_bpe_49k.json"))
