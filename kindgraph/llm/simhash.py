"""SimHash near-duplicates by pigeonring filtering (operator 1).

A fingerprint's 64 bits are laid on a ring of `m` segments, m over the distance tau. If two fingerprints differ
in at most tau bits, then from some segment on every chain of l consecutive segments differs in at
most l * tau / m bits (the pigeonring principle). The first two links of that chain are a join key: the first
segment is equal, the second differs in one bit at most. One side of the join has the keys as they are, the
other also those with one set bit of the second segment cleared, so each pair meets once for each chain.
What meets is held to the budgets of the longer chains and only then to the full distance.

Equal fingerprints are merged before, so exact copies make no pairs at all. Within every key each fingerprint is first held to one of them, the
leader; components over those links come next, and only fingerprints of different components are compared
after that. So a key that many near copies of one text share costs as much as it has rows. A key that more than `dense`
fingerprints of several components share is taken out of the join: its fingerprints meet in groups by whole segments, the
largest component of a group against the others, in pairs of blocks of `block` rows, each a task of its own. No link between
different components is lost to it, and no task holds more than two blocks.

Texts without words have fingerprint zero and link like any other. A null text counts as empty. A null id has a
fingerprint and takes the component of its links; a component with null ids alone has a null id.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_rows, by_scan_partition, chosen_of, fresh, give_back, of_part, picked, read_table, saved, scratch, small_batches, two, utf8
from .components import components

BITS, SEED = 64, 42


def fingerprint(text: bytes, k: int) -> int:
    """The fingerprint of one text's k-word shingles, as a signed 64-bit number."""
    import xxhash

    words = text.lower().split()  # bytes: A-Z alone change, and white space is x20 and x09-x0D
    if not words:
        return 0
    joined, n = b" ".join(words), max(1, len(words) - k + 1)
    size = np.fromiter(map(len, words), np.int64, len(words))
    end = np.cumsum(size + 1) - 1
    first, last = (end - size)[:n], end[-n:]
    total = np.zeros(BITS, np.int64)
    for i in range(0, n, 65536):
        h = np.array([xxhash.xxh64_intdigest(joined[a:b], SEED) for a, b in zip(first[i:i + 65536].tolist(), last[i:i + 65536].tolist())], "<u8")
        total += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * total > n, bitorder="little").view("<i8")[0])


def fingerprints(docs: DataFrame, words_per_shingle: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp) of every whole text."""

    def run(batches):
        for b in batches:
            yield {"doc_id": b.column(0), "fp": [fingerprint(t, words_per_shingle) for t in utf8(b.column(1))]}

    return arrow_rows(two(docs, id_col, text_col), run, "doc_id long, fp long")


class Ring:
    """Segments of the 64 bits, and the chains' keys as columns."""

    def __init__(self, tau: int, m: int):
        if not tau < m <= BITS // 2 or m < 4:
            raise ValueError("the first segment of a chain is equal only with more segments than differing bits; keys hold two segments, so there are four or more")
        self.tau, self.m = tau, m
        cuts = [round(i * BITS / m) for i in range(m + 1)]
        self.parts = [(cuts[i], cuts[i + 1] - cuts[i]) for i in range(m)]

    def segment(self, fp, i: int):
        at, width = self.parts[i % self.m]
        return F.shiftrightunsigned(fp, at).bitwiseAND(F.lit((1 << width) - 1))

    def key(self, fp, i: int, cleared: int | None = None):
        """Number of the first segment, then the bits of it and the next."""
        wide, next_wide = self.parts[i][1], self.parts[(i + 1) % self.m][1]
        second = self.segment(fp, i + 1)
        if cleared is not None:
            second = second.bitwiseXOR(F.lit(1 << cleared))
        return (F.lit(i).cast("long") * (1 << wide + next_wide)) + F.shiftleft(self.segment(fp, i), next_wide) + second

    def homes(self, fp):
        return F.array(*[self.key(fp, i) for i in range(self.m)])

    def visits(self, fp):
        """Keys with one set bit of the second segment cleared, where a chain of two may differ in one bit."""
        out = []
        for i in range(self.m):
            at, width = self.parts[(i + 1) % self.m]
            if 2 * self.tau // self.m:
                out += [F.when(F.getbit(fp, F.lit(at + j)) == 1, self.key(fp, i, j)) for j in range(width)]
        return F.array_compact(F.array(*out)) if out else F.array().cast("array<long>")

    def chained(self, a, b):
        """Some chain keeps its budget at every length; implied by the distance, but cheaper to fail."""
        diff = a.bitwiseXOR(b)
        counts = [F.bit_count(self.segment(diff, i)) for i in range(self.m)]
        chains = []
        for i in range(self.m):
            total, ok = F.lit(0), F.lit(True)
            for n in range(1, self.m):
                total = total + counts[(i + n - 1) % self.m]
                ok = ok & (total <= n * self.tau // self.m)
            chains.append(ok)
        out = chains[0]
        for c in chains[1:]:
            out = out | c
        return out


def spans(fp: np.ndarray, node: np.ndarray, label: np.ndarray, tau: int, sig: np.ndarray | None = None, least: float = 0.0, holds=None) -> tuple[np.ndarray, np.ndarray]:
    """Edges (u, v) among nodes of different labels that connect what all links connect: fingerprints that differ in at most tau bits and, with signatures, agree in `least` of their places and for which holds(i, j) is true. Pairs that are connected already are not checked."""
    order = np.argsort(node, kind="stable")
    fp, node, label = fp[order].view(np.uint64), node[order], label[order]  # numpy counts the bits of absolute values
    sig = None if sig is None else sig[order]
    n = len(node)
    _, first, own = np.unique(label, return_index=True, return_inverse=True)
    start = first[own]  # a label's first node stands for it
    to = start.copy()
    i, step = 0, 16
    while i < n:
        near = (np.bitwise_count(fp[i:i + step, None] ^ fp[None, i:]) <= tau) & (to[i:i + step, None] != to[None, i:])
        p, q = np.nonzero(near)
        p, q = p + i, q + i
        p, q = p[p < q], q[p < q]
        for k in range(0, len(p), 32768):
            u, v = p[k:k + 32768], q[k:k + 32768]
            far = to[u] != to[v]
            u, v = u[far], v[far]
            if sig is not None and len(u):
                same = (sig[u] == sig[v]).mean(axis=1)
                rank = np.argsort(-same, kind="stable")[:int((same >= least).sum())]  # the likeliest first, which spare the others
                u, v = _checked(to, u[rank], v[rank], lambda x, y: holds(order[x], order[y]))
            while len(u):
                x, y = to[u], to[v]
                if (x == y).all():
                    break
                new = np.arange(n)
                np.minimum.at(new, np.maximum(x, y), np.minimum(x, y))
                while (new[new] != new).any():
                    new = new[new]
                to = new[to]
        i, step = i + step, min(2 * step, 256)
    moved = np.unique(start)
    moved = moved[to[moved] != moved]
    return node[moved], node[to[moved]]


def _checked(to: np.ndarray, u: np.ndarray, v: np.ndarray, holds) -> tuple[np.ndarray, np.ndarray]:
    """Of the pairs those that hold and are not connected by earlier ones."""
    up: dict[int, int] = {}

    def top(x: int) -> int:
        while (y := up.get(x, x)) != x:
            up[x] = x = up.get(y, y)
        return x

    out = []
    for x, y in zip(u.tolist(), v.tolist()):
        a, b = top(int(to[x])), top(int(to[y]))
        if a != b and holds(x, y):
            up[max(a, b)] = min(a, b)
            out.append((x, y))
    found = np.array(out, np.int64).reshape(-1, 2)
    return found[:, 0], found[:, 1]


def keyed(rows: DataFrame, keys) -> DataFrame:
    """rows (node, fp, table, label) by the keys of their table."""
    return rows.withColumn("key", F.explode(keys)).withColumn("key", F.col("key") + F.col("table") * F.lit(1 << 40))


def stars(rows: DataFrame, tau: int, m: int) -> DataFrame:
    """(a, b): nodes that differ in at most tau bits from the smallest node that shares a key with them. rows: (node, fp, table, label)."""
    homes = keyed(rows, Ring(tau, m).homes(F.col("fp")))
    lead = homes.groupBy("key").agg(F.min_by(F.struct("node", "fp"), "node").alias("lead"), F.count("*").alias("n")).where("n > 1").select("key", "lead.*").withColumnsRenamed({"node": "a", "fp": "fa"})
    return homes.join(lead, "key").where((F.col("node") > F.col("a")) & (F.bit_count(F.col("fp").bitwiseXOR(F.col("fa"))) <= tau)).select("a", F.col("node").alias("b")).distinct()


def candidates(rows: DataFrame, tau: int, m: int, dense: int, few: int | None = None) -> tuple[DataFrame, DataFrame, DataFrame | None]:
    """Of rows (node, fp, table, label): (a, b) of different labels that differ in at most tau bits, found by chains; and the rows that meet other labels in a key of more than `dense` of them, whose pairs are not listed.

    With few, pairs are listed only of keys that at most `few` share; of those between, the rows themselves come third: (key, node, fp, label, home), for `met_in_runs`.
    """
    ring = Ring(tau, m)
    homes, visits = keyed(rows, ring.homes(F.col("fp"))), keyed(rows, ring.visits(F.col("fp")))
    crowded = saved(homes.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > (dense if few is None else min(few, dense))), "dense-keys")
    sparse = homes.join(crowded, "key", "left_anti")
    right = sparse.select(F.col("node").alias("b"), F.col("fp").alias("fb"), F.col("label").alias("lb"), "key")
    left = lambda df, home: df.select(F.col("node").alias("a"), F.col("fp").alias("fa"), F.col("label").alias("la"), "key", F.lit(home).alias("home"))
    a, b = F.col("fa"), F.col("fb")
    apart = (F.col("la") != F.col("lb")) & (~F.col("home") | (F.col("a") < F.col("b")))
    met = left(sparse, True).unionByName(left(visits, False)).join(right, "key").where(apart & ring.chained(a, b) & (F.bit_count(a.bitwiseXOR(b)) <= tau)).select("a", "b").distinct()
    every = homes.withColumn("home", F.lit(True)).unionByName(visits.withColumn("home", F.lit(False))).join(crowded, "key")
    mixed = every.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low <> high").select("key")
    every = every.join(mixed, "key", "left_semi")
    crowds = saved(every.where(F.col("n") > dense).select("node", "fp", "table", "label").distinct(), "dense-rows")
    return met, crowds, None if few is None else saved(every.where(F.col("n") <= dense).select("key", "node", "fp", "label", "home"), "run-rows")


def met_in_runs(rows: DataFrame, signatures: DataFrame, tau: int, least: float) -> DataFrame:
    """(a, b) of rows (key, node, fp, label, home): each with the homes of its key that have another label, differ in at most tau bits and agree in `least` of the signatures' (node, sig) places. Pairs that do not agree never leave their task, which holds one batch and one key's homes."""

    def run(batches):
        kept = None
        for b in batches:
            now = [b.column(i).to_numpy(zero_copy_only=False) for i in range(5)] + [np.frombuffer(b"".join(b.column(5).to_pylist()), "<u2").reshape(b.num_rows, -1)]
            old = 0 if kept is None else len(kept[0])
            if old:
                now = [np.concatenate(x) for x in zip(kept, now)]
            key, node, fp, label, home, sig = now
            fp = fp.view(np.uint64)
            first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
            found = [np.zeros((0, 2), np.int64)]
            for i, j in zip(first.tolist(), [*first[1:].tolist(), len(key)]):
                h, at = i + int(home[i:j].sum()), max(i, old)  # a key's homes come first
                for k in range(at, j, 4096):
                    e = min(k + 4096, j)
                    near = (np.bitwise_count(fp[k:e, None] ^ fp[None, i:h]) <= tau) & (label[k:e, None] != label[None, i:h])
                    p, q = np.nonzero(near)
                    p, q = p + k, q + i
                    once = ~home[p] | (p > q)
                    p, q = p[once], q[once]
                    for c in range(0, len(p), 16384):
                        u, v = p[c:c + 16384], q[c:c + 16384]
                        same = (sig[u] == sig[v]).mean(axis=1) >= least
                        found.append(np.stack([node[u[same]], node[v[same]]], axis=1))
            last = slice(first[-1], first[-1] + int(home[first[-1]:].sum())) if len(key) else slice(0, 0)
            kept = [x[last].copy() for x in now]
            pairs = np.concatenate(found)
            yield {"a": pa.array(pairs.min(axis=1, initial=np.iinfo(np.int64).max)), "b": pa.array(pairs.max(axis=1, initial=np.iinfo(np.int64).min))}

    dealt = rows.join(signatures, "node").select("key", "node", "fp", "label", "home", "sig").repartition("key").sortWithinPartitions("key", F.desc("home"))
    return arrow_rows(dealt, run, "a long, b long").distinct()


def dense_links(rows: DataFrame, tau: int, m: int, block: int, **checked) -> DataFrame:
    """spans' edges (a, b) of all rows (node, fp, table, label). Two of them that link share a whole segment, so they meet in one of m groups."""
    ring = Ring(tau, m)
    keys = F.array(*[F.lit(i).cast("long") * (1 << 32) + ring.segment(F.col("fp"), i) for i in range(m)])
    return in_blocks(keyed(rows, keys).select("key", "node", "fp", "label"), tau, block, **checked)


def in_blocks(rows: DataFrame, tau: int, block: int, texts: DataFrame | None = None, least: float = 0.0, similarity: float = 0.0, block_bytes: int = 32 << 20) -> DataFrame:
    """spans' edges (a, b) within each key of rows (key, node, fp, label). The rows of a key's largest label, which need no comparison with each other, and all others are dealt into blocks; each two blocks, one of them of the others, are a task.

    With texts (node, sig, shingles), pairs are held to `least` of the signatures and then to `similarity` of the shingle sets; a block has at most about `block` rows and `block_bytes` of sets.
    """
    weight = rows.withColumn("bytes", F.lit(0).cast("long")) if texts is None else rows.join(texts.select("node", F.octet_length("shingles").cast("long").alias("bytes")), "node")
    counts = weight.groupBy("key", "label").agg(F.count("*").alias("n"), F.sum("bytes").alias("bytes")).groupBy("key").agg(F.max_by(F.struct("label", "n", "bytes"), "n").alias("most"), F.sum("n").alias("n"), F.sum("bytes").alias("bytes"))
    blocks = lambda n, size: F.ceil(F.greatest(n / block, size / block_bytes)).cast("int")
    sizes = counts.where("n > most.n").select("key", F.col("most.label").alias("most"), blocks(F.col("most.n"), F.col("most.bytes")).alias("p"), blocks(F.col("n") - F.col("most.n"), F.col("bytes") - F.col("most.bytes")).alias("q"))
    dealt = rows.join(sizes, "key").withColumn("major", F.col("label") == F.col("most"))
    dealt = dealt.withColumn("h", F.pmod(F.xxhash64("node"), F.when(F.col("major"), F.col("p")).otherwise(F.col("q"))).cast("int") + F.when(F.col("major"), F.col("q")).otherwise(0))
    dealt = dealt.withColumn("o", F.explode(F.sequence(F.lit(0), F.when(F.col("major"), F.col("q")).otherwise(F.col("p") + F.col("q")) - 1)))
    dealt = dealt.select("key", "node", "fp", "label", F.least("h", "o").alias("x"), F.greatest("h", "o").alias("y"))
    checked = texts is not None
    if checked:
        dealt = dealt.join(texts, "node")

    def compare(pdf: pd.DataFrame) -> pd.DataFrame:
        sig, holds = None, None
        if checked:
            sig = np.frombuffer(b"".join(pdf["sig"]), "<u2").reshape(len(pdf), -1)
            sets = [np.frombuffer(x, "<u8") for x in pdf["shingles"]]
            holds = lambda i, j: alike_sets(sets[i], sets[j], similarity)
        u, v = spans(*(pdf[c].to_numpy(np.int64) for c in ("fp", "node", "label")), tau, sig, least, holds)
        give_back()
        return pd.DataFrame({"a": u, "b": v})

    return dealt.groupBy("key", "x", "y").applyInPandas(compare, "a long, b long")


def labelled(rows: DataFrame, labels: DataFrame) -> DataFrame:
    """rows (node, ...) with the label of their component; a node without links is its own."""
    return rows.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))


def links(prints: DataFrame, tau: int, m: int, dense: int, block: int) -> DataFrame:
    """Edges (a, b) between different nodes of prints (node, fp) that have the same components as all links of at most tau bits."""
    rows = prints.select("node", "fp", F.lit(0).cast("long").alias("table"))
    labels = saved(components(stars(rows.withColumn("label", F.col("node")), tau, m)), "stars")
    rows = saved(labelled(rows, labels), "labelled")
    met, crowds, _ = candidates(rows, tau, m, dense)
    met = met.unionByName(labels.where("node <> label").select(F.col("label").alias("a"), F.col("node").alias("b")))
    return met if crowds.isEmpty() else met.unionByName(dense_links(crowds, tau, m, block))


def agreeing(pairs: DataFrame, signatures: DataFrame, least: float) -> DataFrame:
    """The pairs whose signatures (node, sig) agree in `least` of their 16-bit places."""
    side = lambda n: signatures.select(F.col("node").alias(n), F.col("sig").alias("sig_" + n))

    def run(batches):
        for x in batches:
            same = [(np.frombuffer(p, "<u2") == np.frombuffer(q, "<u2")).mean() >= least for p, q in zip(x.column(2).to_pylist(), x.column(3).to_pylist())]
            keep = pa.array(np.flatnonzero(same))
            yield {"a": x.column(0).take(keep), "b": x.column(1).take(keep)}

    return arrow_rows(pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "sig_a", "sig_b"), run, "a long, b long")


def near_duplicates(docs: DataFrame, tau: int = 4, words_per_shingle: int = 5, m: int | None = None, dense: int = 64, block: int = 2048, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp, component_id): component_id is the smallest id reachable over links of at most tau bits."""
    prints = saved(fingerprints(docs, words_per_shingle, id_col, text_col), "fingerprints")
    distinct = saved(prints.groupBy("fp").agg(F.min("doc_id").alias("least")), "distinct-fingerprints")
    labels = saved(components(links(distinct.select(F.col("fp").alias("node"), "fp"), tau, m or tau + 1, dense, block)), "labels")
    linked = labels.join(distinct, labels.node == distinct.fp).select("fp", "label", "least")
    least = linked.groupBy("label").agg(F.min("least").alias("component_id"))
    known = linked.join(least, "label").select("fp", "component_id")
    table = distinct.join(known, "fp", "left").select("fp", F.coalesce("component_id", "least").alias("component_id"))
    return prints.join(table, "fp").select("doc_id", "fp", "component_id")


def word_fingerprint(words: list[bytes], seed: int) -> int:
    """A fingerprint of the words themselves, each weighed by 1 + log of its count: a few changed words move few bits, unrelated texts stay far apart."""
    import xxhash

    if not words:
        return 0
    count = Counter(words)
    h = np.fromiter((xxhash.xxh64_intdigest(w, seed) for w in count), np.uint64, len(count))
    weight = 1 + np.log(np.fromiter(count.values(), np.float64, len(count)))
    total = np.zeros(BITS)
    for i in range(0, len(h), 65536):
        total += weight[i:i + 65536] @ np.unpackbits(h[i:i + 65536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    return int(np.packbits(2 * total > weight.sum(), bitorder="little").view("<i8")[0])


def min_hashes(words: list[bytes], k: int, size: int) -> bytes:
    """`size` 16-bit places of min-wise hashes of the k-word shingles: two sets agree in as large a share of places as their Jaccard coefficient, nearly."""
    import xxhash

    n = max(1, len(words) - k + 1)
    shingles = {xxhash.xxh64_intdigest(b" ".join(words[i:i + k]), SEED) for i in range(n)} if words else {0}
    h = np.fromiter(shingles, np.uint64, len(shingles))
    rng = np.random.default_rng(SEED)
    odd, add = rng.integers(1, 1 << 63, size, np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, size, np.uint64)
    low = np.full(size, np.iinfo(np.uint64).max, np.uint64)
    with np.errstate(over="ignore"):
        for i in range(0, len(h), 4096):
            x = h[i:i + 4096, None] * odd + add
            low = np.minimum(low, (x ^ (x >> np.uint64(29))).min(axis=0))
    return ((low * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(48)).astype("<u2").tobytes()


def shingle_set(words: list[bytes], k: int) -> np.ndarray:
    """The sorted hashes of the k-word shingles; a text without words has one of its own."""
    import xxhash

    n = max(1, len(words) - k + 1)
    return np.array(sorted({xxhash.xxh64_intdigest(b" ".join(words[i:i + k]), SEED) for i in range(n)} if words else {0}), "<u8")


def banded(signatures: DataFrame, bands: int, width: int) -> DataFrame:
    """(key, node) of signatures (node, sig): the keys of two nodes or more, one for each of `bands` bands that agree in all `width` places."""
    keys = [F.xxhash64(F.lit(i), F.substring("sig", 1 + 2 * width * i, 2 * width)) for i in range(bands)]
    keyed = signatures.select("node", F.explode(F.array(*keys)).alias("key"))
    return keyed.join(keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").select("key"), "key").select("key", "node")


def led(shared: DataFrame, labels: DataFrame | None) -> DataFrame:
    """(a, b): each node of a key of shared (key, node) with the key's leader, where their labels differ. The leader is the smallest node; with labels, one by a hash, so that a node meets another in each of its keys."""
    if labels is None:
        rows, rank = shared.withColumn("label", F.col("node")), F.col("node")
    else:
        rows, rank = labelled(shared, labels), F.xxhash64("key", "node")
    lead = rows.groupBy("key").agg(F.min_by(F.struct("node", "label"), rank).alias("lead"), F.min("label").alias("low"), F.max("label").alias("high")).where("low <> high")
    met = rows.join(lead, "key").where(F.col("label") != F.col("lead.label"))
    return met.select(F.least("node", "lead.node").alias("a"), F.greatest("node", "lead.node").alias("b")).distinct()


def sets_of(rows: DataFrame, nodes: DataFrame, k: int) -> DataFrame:
    """(node, shingles) of those rows (node, text) whose node is in nodes."""

    path = by_scan_partition(nodes.distinct(), "chosen")

    def run(batches):
        for b in chosen_of(batches, path, 0):
            yield {"node": b.column(0), "shingles": [shingle_set(t.lower().split(), k).tobytes() for t in utf8(b.column(1))]}

    return arrow_rows(rows, run, "node long, shingles binary")


def signatures_of(path: str, nodes: DataFrame) -> DataFrame:
    """(node, sig) of nodes from by_scan_partition's folder of signatures; only those asked for are shuffled."""

    def look_up(pdf: pd.DataFrame) -> pd.DataFrame:
        t = of_part(path, int(pdf["part"].iloc[0]), ["node", "sig"])
        t = t.filter(pa.array(np.isin(t["node"].to_numpy(), pdf["node"].to_numpy())))
        give_back()
        return pd.DataFrame({"node": t["node"].to_numpy(), "sig": t["sig"].to_pylist()})

    return nodes.distinct().withColumn("part", F.shiftright("node", 33)).groupBy("part").applyInPandas(look_up, "node long, sig binary")  # a part has the rows of a scan task at most


def alike_sets(p: np.ndarray, q: np.ndarray, similarity: float) -> bool:
    """Whether two sorted sets have a Jaccard coefficient of `similarity` or more."""
    if min(len(p), len(q)) < similarity * max(len(p), len(q)) - 1e-9:
        return False
    both = len(np.intersect1d(p, q, assume_unique=True))
    return both >= similarity * (len(p) + len(q) - both) - 1e-9


def alike(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """The pairs (a, b) whose shingle sets (node, shingles) have a Jaccard coefficient of `similarity` or more."""
    side = lambda n: sets.select(F.col("node").alias(n), F.col("shingles").alias("of_" + n))

    def run(batches):
        for x in batches:
            pairs = zip(x.column(2).to_pylist(), x.column(3).to_pylist())
            keep = pa.array([i for i, (p, q) in enumerate(pairs) if alike_sets(np.frombuffer(p, "<u8"), np.frombuffer(q, "<u8"), similarity)], pa.int64())
            yield {"a": x.column(0).take(keep), "b": x.column(1).take(keep)}

    return arrow_rows(pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "of_a", "of_b"), run, "a long, b long")


def one_of_each(docs: DataFrame, similarity: float = 0.8, words_per_shingle: int = 5, tables: int = 2, tau: int = 4, places: int = 256, dense: int = 64, block: int = 2048, id_col: str = "doc_id", text_col: str = "text", band: int = 6, crowd: int = 8, doubt: float = 0.12, few: int = 4) -> DataFrame:
    """docs without all but one row of each group of near copies, with the same columns.

    Equal texts are one group at once. Different texts are candidates if one of `tables` word fingerprints, of different seeds, differs in at most tau bits, found by pigeonring filtering; or if all `band` places
    of one of the places // band bands of their shingle sets' min-wise hashes agree, which at a Jaccard coefficient of 0.8 fails for three pairs in a million.
    A candidate whose min-wise hashes agree in `similarity` - doubt of the places links if the shingle sets themselves have a coefficient of `similarity`.

    Candidates of a band are first held to one leader of each key, then to another by a hash; components over those links are computed in between, and after them only texts of different components are
    compared: listed where at most `crowd` texts share a band, or `few` a fingerprint's key; up to `dense` in runs of a key, of which only pairs whose min-wise hashes agree are listed; else in blocks, where pairs that are connected already are passed over.
    Of each component the row with the smallest id stays; of rows with that id, one. A null id is larger than any other. docs is a written table, whose scans number rows alike; no stage shuffles its texts.
    """
    uid, digest = fresh(docs, "row", "text_digest")
    text = F.coalesce(F.col(f"`{text_col}`"), F.lit(""))
    rows = docs.withColumn(uid, F.monotonically_increasing_id())  # the same in every scan of a written table
    rank = F.struct(F.col(f"`{id_col}`").isNull().alias("none"), F.col(f"`{id_col}`").alias("id"), F.col(uid).alias("node"))
    texts = saved(rows.groupBy(F.unhex(F.sha2(text, 256)).alias(digest)).agg(F.min(rank).alias("r")).select("r.node", "r.none", "r.id"), "texts")

    first = by_scan_partition(texts.select("node"), "chosen")

    def run(batches):
        for b in chosen_of(batches, first, 0):
            made = [(min_hashes(w, words_per_shingle, places), *(word_fingerprint(w, SEED + i) for i in range(tables))) for w in (t.lower().split() for t in utf8(b.column(1)))]
            yield {"node": b.column(0), "sig": [m[0] for m in made]} | {f"f{i}": [m[i + 1] for m in made] for i in range(tables)}

    numbered = rows.select(F.col(uid).alias("node"), text.alias("text"))
    schema = "node long, sig binary, " + ", ".join(f"f{i} long" for i in range(tables))
    path = scratch(docs.sparkSession, "word-fingerprints")
    every = arrow_rows(numbered, run, schema)
    with small_batches(docs.sparkSession):
        every.withColumn("part", F.shiftright("node", 33)).write.partitionBy("part").option("compression", "zstd").parquet(path)  # a scan task's rows are of one part
    prints = docs.sparkSession.read.schema(schema + ", part long").parquet(path)
    signatures = prints.select("node", "sig")
    ends = lambda pairs: pairs.select(F.explode(F.array("a", "b")).alias("node"))

    def linked(pairs: DataFrame, more: DataFrame | None = None) -> DataFrame:
        """Those of the pairs (a, b), and of more whose min-wise hashes agree, that link."""
        pairs = saved(pairs, "pairs")
        likely = agreeing(pairs, saved(signatures_of(path, ends(pairs)), "signatures"), similarity - doubt)
        likely = saved(likely if more is None else likely.unionByName(more).distinct(), "likely")
        return alike(likely, saved(sets_of(numbered, ends(likely), words_per_shingle), "shingles"), similarity)

    shared = saved(banded(signatures, places // band, band), "bands")
    labels = saved(components(linked(led(shared, None))), "labels")
    edge = labels.where("node <> label").select(F.col("label").alias("a"), F.col("node").alias("b"))
    labels = saved(components(edge.unionByName(linked(led(shared, labels)))), "labels")

    table = F.posexplode(F.array(*[F.col(f"f{i}") for i in range(tables)])).alias("table", "fp")
    ringed = saved(labelled(prints.select("node", table), labels).select("node", "fp", F.col("table").cast("long"), "label"), "labelled")
    met, crowds, runs = candidates(ringed, tau, tau + 1, dense, few)
    runs = met_in_runs(runs, saved(signatures_of(path, runs.select("node")), "signatures"), tau, similarity - doubt)
    grouped = labelled(shared, labels)
    mixed = saved(grouped.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high"), F.count("*").alias("n")).where("low <> high").select("key", "n"), "mixed")
    grouped = grouped.join(mixed, "key")
    few = grouped.where(F.col("n") <= crowd)
    one, two = few.select("key", F.col("node").alias("a"), F.col("label").alias("la")), few.select("key", F.col("node").alias("b"), F.col("label").alias("lb"))
    met = met.unionByName(one.join(two, "key").where("a < b and la <> lb").select("a", "b"))
    edges = labels.where("node <> label").select(F.col("label").alias("a"), F.col("node").alias("b"))
    edges = edges.unionByName(linked(met.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), runs))
    many = saved(grouped.where(F.col("n") > crowd).select("key", "node", F.lit(0).cast("long").alias("fp"), "label"), "crowded-bands")
    nodes = saved(crowds.select("node").unionByName(many.select("node")).distinct(), "crowded")
    if not nodes.isEmpty():
        known = saved(sets_of(numbered, nodes, words_per_shingle).join(signatures_of(path, nodes), "node"), "crowded-texts")
        how = {"texts": known, "least": similarity - doubt, "similarity": similarity}
        edges = edges.unionByName(dense_links(crowds, tau, tau + 1, block, **how)).unionByName(in_blocks(many, tau, block, **how))
    labels = saved(components(edges), "labels")
    best = labels.join(texts, "node").groupBy("label").agg(F.min(F.struct("none", "id", "node")).alias("r")).select(F.col("r.node").alias("node"))
    gone = labels.select("node").join(best, "node", "left_anti")
    stay = texts.select("node").join(gone, "node", "left_anti").select(F.col("node").alias(uid))
    return picked(rows, uid, stay.withColumnRenamed(uid, "node")).drop(uid)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(read_table(spark, sf_dir, "documents"), tau=4, words_per_shingle=4)
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
