"""Scores of a Brown class-based bigram model (operator 9).

Words are lower-cased (A-Z); every text ends with an end token, which is also what its first word follows. Exchange clustering gives every
training word a class, in two parts. The `units` most frequent words, and `suffixes` units that stand for all other words by their last three bytes, are
moved between classes until a sweep gains less than `tolerance` of the likelihood. Then each of the other training words, however many there are, is moved
to the class in which the likelihood of what follows what is largest, all else as it was. P(word | word before) = P(class | class before) * P(word | class): what a word is
followed by depends, for words besides the units, on their suffix's class, and what it is predicted by on its own class. There is additive smoothing on
the transitions, and one count more for each word, and for words never seen, of a class; a word never seen has its suffix's class.

Exchange of units: the state is a class for each unit, bounded by units + suffixes. A row for each unit lists the units it
follows and precedes with their counts over all training texts. In each round the rows are read once for the
class-to-class counts and once to move units, every second one in turn, to the class in which the likelihood of the
class bigrams is largest, all else as it was; a round whose moves together lower it is undone, and fewer units move at a time after it. Nothing else comes to the driver.
Exchange of all other words: counts of (word, class before) are summed within tasks, then by word, and a word's row tells its class.

Word counts are a table of any size, and so are the other words' classes. The `head` most frequent counts go to every task; counts and classes of other words of
a text are joined to it by word, so neither a frequent word makes a hot join key nor a rare one needs memory.

Null texts count as empty: an end token alone. A null id is in training. Repeated rows count each.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_rows, read_table, saved, two, utf8

#: The end token, which is no word as words are not empty.
END = b""


def held_out(doc_id, folds: int = 7, fold: int = 2):
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % folds == fold, F.lit(False))


def suffix_of(word: bytes, suffixes: int) -> int:
    return zlib.crc32(word[-3:]) % suffixes


def word_counts(train: DataFrame, flush: int = 400_000) -> DataFrame:
    """(word, c) of training texts, counted within tasks before they are shuffled; END counts the texts."""

    def run(batches):
        count: Counter = Counter()
        for b in batches:
            texts = utf8(b.column(1))
            for t in texts:
                count.update(t.lower().split())
                if len(count) >= flush:
                    yield {"word": list(count), "c": list(count.values())}
                    count = Counter()
            count[END] += len(texts)
        if count:
            yield {"word": list(count), "c": list(count.values())}

    return arrow_rows(train, run, "word binary, c long").groupBy("word").agg(F.sum("c").alias("c"))


class Lexicon:
    """The head of the word counts: numbers of its words, their counts and units. Bounded by `head` rows."""

    def __init__(self, words: list[bytes], counts: np.ndarray, units: int, suffixes: int):
        self.words, self.counts, self.suffixes = words, counts, suffixes
        self.clustered = min(units, len(words))
        self.units = self.clustered + suffixes
        self._number = self._unit = None

    def __getstate__(self):
        return self.__dict__ | {"_number": None, "_unit": None}

    def number(self) -> dict[bytes, int]:
        if self._number is None:
            self._number = {w: i for i, w in enumerate(self.words)}
            self._unit = np.array([i if i < self.clustered else self.clustered + suffix_of(w, self.suffixes) for i, w in enumerate(self.words)], np.int32)
        return self._number

    def unit(self) -> np.ndarray:
        self.number()
        return self._unit


def bigrams(train: DataFrame, lexicon, flush: int = 4_000_000) -> DataFrame:
    """(u, v, n): how often unit v follows unit u in training texts."""

    def run(batches):
        x = lexicon.value
        number, unit, n = x.number(), x.unit(), x.units
        end, parts, held = number.get(END, 0), [], 0

        def count():
            pairs, c = np.unique(np.concatenate(parts), return_counts=True)
            return {"u": pa.array((pairs // n).astype(np.int32)), "v": pa.array((pairs % n).astype(np.int32)), "n": pa.array(c.astype(np.int64))}

        for b in batches:
            for t in utf8(b.column(1)):
                words = t.lower().split()
                at = np.array([number.get(w, -1) for w in words], np.int64)
                own = np.where(at >= 0, unit[at], 0).astype(np.int64) if len(at) else at
                for i in np.flatnonzero(at < 0):
                    own[i] = x.clustered + suffix_of(words[i], x.suffixes)
                own = np.concatenate([[end], own, [end]])
                parts.append(own[:-1] * n + own[1:])
                held += len(own)
                if held >= flush:
                    yield count()
                    parts, held = [], 0
        if parts:
            yield count()

    return arrow_rows(train, run, "u int, v int, n long").groupBy("u", "v").agg(F.sum("n").alias("n"))


def neighbours(pairs: DataFrame) -> DataFrame:
    """A row for each unit: the units after and before it with counts; each list is bounded by the number of units."""
    after = pairs.groupBy(F.col("u").alias("unit")).agg(F.collect_list(F.struct("v", "n")).alias("a"))
    before = pairs.groupBy(F.col("v").alias("unit")).agg(F.collect_list(F.struct("u", "n")).alias("b"))
    joined = after.join(before, "unit", "full")
    return joined.select("unit", F.col("a.v").alias("next"), F.col("a.n").alias("next_n"), F.col("b.u").alias("prev"), F.col("b.n").alias("prev_n"))


def xlogx(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1))


def class_counts(table: DataFrame, of: np.ndarray, classes: int, below: int | None = None) -> np.ndarray:
    """Class-to-class counts, summed within tasks; of what follows, only units under `below` where it is given."""

    def run(batches):
        total = np.zeros((classes, classes))
        for b in batches:
            unit, ids, n = b.column(0).to_pylist(), b.column(1), b.column(2)
            for i, u in enumerate(unit):
                if ids[i].is_valid:
                    at, c = ids[i].values.to_numpy(), n[i].values.to_numpy(zero_copy_only=False)
                    if below is not None:
                        at, c = at[at < below], c[at < below]
                    total[of[u]] += np.bincount(of[at], c, classes)
        yield {"row": [total.ravel().tolist()]}

    parts = arrow_rows(table.select("unit", "next", "next_n"), run, "row array<double>").select(F.posexplode("row"))
    out = np.zeros(classes * classes)
    for pos, s in parts.groupBy("pos").agg(F.sum("col")).collect():  # classes squared numbers
        out[pos] = s
    return out.reshape(classes, classes)


def best_class(own: int, after: np.ndarray, before: np.ndarray, loop: float, joint: np.ndarray) -> int:
    """The class for one unit that makes the class bigrams most likely, all else fixed; ties stay or take the smallest.

    after, before: the unit's counts by class, without those with itself; loop: those with itself.
    """
    k = len(joint)
    n = joint.copy()
    n[own] -= after
    n[:, own] -= before
    n[own, own] -= loop
    row, col = n.sum(1) + before, n.sum(0) + after  # what leads to the unit, or from it, stays with its class
    out, into = after.sum() + loop, before.sum() + loop
    i = np.arange(k)
    gain = (xlogx(n + after) - xlogx(n)).sum(1) + (xlogx(n.T + before) - xlogx(n.T)).sum(1)
    both = n[i, i]
    gain += xlogx(both + after + before + loop) - xlogx(both + after) - xlogx(both + before) + xlogx(both)
    gain -= xlogx(row + out) - xlogx(row) + xlogx(col + into) - xlogx(col)
    best = int(np.argmax(gain))
    return own if gain[best] <= gain[own] + 1e-9 else best


def likelihood(joint: np.ndarray) -> float:
    return float(xlogx(joint).sum() - xlogx(joint.sum(1)).sum() - xlogx(joint.sum(0)).sum())


def exchange(table: DataFrame, units: int, classes: int, rounds: int, tolerance: float = 0.0) -> tuple[np.ndarray, np.ndarray, list[float]]:
    """Class of each unit, class-to-class counts, and the likelihood after each round. Ends when no unit moves in a sweep, or a sweep gains no more than `tolerance` of the likelihood."""
    of = (np.arange(units) % classes).astype(np.int32)
    joint = class_counts(table, of, classes)
    trace = [likelihood(joint)]
    parts, quiet = 2, 0
    for r in range(rounds):

        def run(batches, of=of, joint=joint, parts=parts, turn=r):
            for b in batches:
                got, new = [], []
                for i, u in enumerate(b.column(0).to_pylist()):
                    if u % parts != turn % parts:
                        continue
                    after, before, loop = np.zeros(classes), np.zeros(classes), 0.0
                    for ids, n, out in ((b.column(1)[i], b.column(2)[i], after), (b.column(3)[i], b.column(4)[i], before)):
                        if ids.is_valid:
                            at, c = ids.values.to_numpy(), n.values.to_numpy(zero_copy_only=False).astype(float)
                            own = at == u
                            if own.any():
                                loop = float(c[own].sum())
                                c[own] = 0
                            out += np.bincount(of[at], c, classes)
                    k = best_class(int(of[u]), after, before, loop, joint)
                    if k != of[u]:
                        got.append(u)
                        new.append(k)
                yield {"unit": got, "class": new}

        moves = arrow_rows(table, run, "unit int, class int").collect()  # at most one for each unit
        if not moves:
            quiet += 1
            if quiet == parts:
                break
            continue
        new = of.copy()
        for u, k in moves:
            new[u] = k
        new_joint = class_counts(table, new, classes)
        if likelihood(new_joint) <= trace[-1]:
            parts = min(2 * parts, 64)
            continue
        of, joint, quiet = new, new_joint, 0
        trace.append(likelihood(joint))
        if tolerance and parts == 2 and len(trace) > parts + 1 and trace[-1] - trace[-1 - parts] <= tolerance * abs(trace[0]):
            break
    return of, joint, trace


def contexts(train: DataFrame, lexicon, of: np.ndarray, classes: int, flush: int = 400_000) -> DataFrame:
    """(word, ks, ns): of each training word that is no unit, how often it follows which class; at most `classes` of them."""

    def run(batches):
        x = lexicon.value
        number, unit = x.number(), x.unit()
        klass = of[unit] if len(unit) else np.zeros(0, np.int32)
        end_class = int(klass[number[END]]) if END in number else 0
        count: Counter = Counter()
        codes, held = [], 0  # of words in the lexicon

        def counted():
            pairs, c = np.unique(np.concatenate(codes), return_counts=True)
            for i in range(0, len(pairs), 50_000):
                own = pairs[i:i + 50_000]
                yield {"word": [x.words[w] for w in (own // classes).tolist()], "k": pa.array((own % classes).astype(np.int32)), "n": pa.array(c[i:i + 50_000].astype(np.int64))}

        for b in batches:
            for t in utf8(b.column(1)):
                words = t.lower().split()
                if not words:
                    continue
                at = np.array([number.get(w, -1) for w in words], np.int64)
                c = np.where(at >= 0, klass[at], 0)
                out = np.flatnonzero(at < 0).tolist()
                for i in out:
                    c[i] = of[x.clustered + suffix_of(words[i], x.suffixes)]
                before = np.concatenate([[end_class], c[:-1]])
                known = at >= x.clustered
                codes.append(at[known] * classes + before[known])
                held += len(codes[-1])
                count.update(zip([words[i] for i in out], before[out].tolist()))
                if held >= 4_000_000:
                    yield from counted()
                    codes, held = [], 0
                if len(count) >= flush:
                    yield {"word": [w for w, _ in count], "k": [k for _, k in count], "n": list(count.values())}
                    count = Counter()
        if codes:
            yield from counted()
        if count:
            yield {"word": [w for w, _ in count], "k": [k for _, k in count], "n": list(count.values())}

    rows = arrow_rows(train, run, "word binary, k int, n long").repartition("word")  # no unit, so no word is hot; both aggregations keep this partitioning
    return rows.groupBy("word", "k").agg(F.sum("n").alias("n")).groupBy("word").agg(F.collect_list("k").alias("ks"), F.collect_list("n").alias("ns"))


def best_following(own: np.ndarray, row: np.ndarray, k: np.ndarray, n: np.ndarray, joint: np.ndarray) -> np.ndarray:
    """The class of each word, of which own is the present one, that makes what follows classes most likely, all else fixed; ties take the smallest class. Its counts are the entries (row, k, n), in the order of rows."""
    at = np.flatnonzero(np.diff(row, prepend=-1))
    total = np.add.reduceat(n, at)
    base, less = joint[k], joint[k, own[row]]
    gain = xlogx(base + n[:, None]) - xlogx(base)
    i = np.arange(len(k))
    gain[i, own[row]] = xlogx(less) - xlogx(less - n)  # there without the word first
    out = np.add.reduceat(gain, at)
    size = joint.sum(0)
    fall = xlogx(size + total[:, None]) - xlogx(size)
    w = np.arange(len(own))
    fall[w, own] = xlogx(size[own]) - xlogx(size[own] - total)
    return np.argmax(out - fall, axis=1)


def other_classes(found: DataFrame, of: np.ndarray, clustered: int, suffixes: int, joint: np.ndarray) -> DataFrame:
    """(word, c, class, ks, ns) of the words of contexts: their counts and classes."""

    def run(batches):
        for b in batches:
            words, ks, ns = b.column(0).to_pylist(), b.column(1), b.column(2)
            if not words:
                continue
            own = np.array([of[clustered + suffix_of(w, suffixes)] for w in words])
            row = np.repeat(np.arange(len(words)), np.diff(ks.offsets.to_numpy()))
            k, n = ks.flatten().to_numpy(), ns.flatten().to_numpy().astype(float)
            best = best_following(own, row, k, n, joint)
            yield {"word": b.column(0), "c": np.add.reduceat(n, np.flatnonzero(np.diff(row, prepend=-1))).astype(np.int64).tolist(), "class": best.tolist(), "ks": ks, "ns": ns}

    return arrow_rows(found, run, "word binary, c long, class int, ks array<int>, ns array<long>")


def train(rows: DataFrame, units: int = 8192, suffixes: int = 1024, head: int = 262_144, classes: int = 48, rounds: int = 8, delta: float = 0.5, tolerance: float = 1e-3) -> dict:
    """The model of training texts (doc_id, text). counts, with the classes of words that are no units, is a table; the rest is bounded by head, units, suffixes and classes."""
    spark = rows.sparkSession
    counts = saved(word_counts(rows), "word-counts")
    n, v = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    top = counts.orderBy((F.col("word") == F.lit(END)).desc(), F.desc("c"), "word").limit(head).toArrow()
    words, often = [w or b"" for w in top["word"].to_pylist()], np.array(top["c"].to_pylist(), np.int64)
    least = int(often[-1]) if v > head else 0  # words as frequent as the first one left out are left out too, so a count tells the head
    words, often = [w for w, c in zip(words, often) if c > least or w == END], often[[c > least or w == END for w, c in zip(words, often)]]
    lexicon = spark.sparkContext.broadcast(Lexicon(words, often, units, suffixes))
    x = lexicon.value
    table = saved(neighbours(saved(bigrams(rows, lexicon), "bigrams")), "unit-neighbours")
    of, joint, trace = exchange(table, x.units, classes, rounds, tolerance)
    rest = saved(other_classes(contexts(rows, lexicon, of, classes), of, x.clustered, suffixes, joint), "word-classes")
    size, kinds = np.zeros(classes), np.zeros(classes)
    np.add.at(size, of[:x.clustered], x.counts[:x.clustered])
    np.add.at(kinds, of[:x.clustered], 1)
    for k, c, m in rest.groupBy("class").agg(F.sum("c"), F.count("*")).collect():  # a row for each class
        size[k] += c
        kinds[k] += m
    own = of[np.concatenate([np.arange(x.clustered), [x.clustered + suffix_of(w, suffixes) for w in words[x.clustered:]]]).astype(np.int64)] if words else of[:0]
    place, found = x.number(), rest.where(F.col("c") > least).select("word", "class").toArrow()  # those of the head that are no units
    for w, k in zip(found["word"].to_pylist(), found["class"].to_pylist()):
        own[place[w]] = k
    after = class_counts(table, of, classes, x.clustered)
    for k, c, m in rest.select("class", F.explode(F.arrays_zip("ks", "ns")).alias("e")).groupBy("e.ks", "class").agg(F.sum("e.ns")).collect():  # classes squared
        after[k, c] += m
    move = np.log10((after + delta) / (after.sum(1, keepdims=True) + delta * classes))
    return {"counts": rest.select("word", "c", "class"), "n": int(n), "v": int(v), "lexicon": lexicon, "class_of": of, "head_class": own, "move": move, "log_size": np.log10(size + kinds + 1), "trace": trace}


def score(docs: DataFrame, model: dict) -> DataFrame:
    """(row, doc_id, held_out, n_tokens, n_known, base_score, score) of texts (doc_id, text, held_out)."""
    lexicon, of, emitted, move, log_size = (model[k] for k in ("lexicon", "class_of", "head_class", "move", "log_size"))
    base, classes = math.log10(model["n"] + model["v"] + 1), len(log_size)
    steps = move - log_size  # what a class costs after another, with its word's share still to come

    def run(batches):
        x = lexicon.value
        number, unit = x.number(), x.unit()
        logs = np.log10(x.counts + 1.0)
        klass = of[unit] if len(unit) else np.zeros(0, np.int32)
        end = number.get(END, -1)
        end_class = int(klass[end]) if end >= 0 else 0
        for b in batches:
            out = {k: [] for k in ("n_tokens", "n_known", "base", "score", "words", "befores", "owns", "times")}
            for t in utf8(b.column(1)):
                words = t.lower().split()
                at = np.array([number.get(w, -1) for w in words] + [end], np.int64)
                known = at >= 0
                # the class a word is followed by, and the one it is told by
                c = np.where(known, klass[at], 0) if len(klass) else np.zeros(len(at), np.int32)
                own = np.where(known, emitted[at], 0) if len(klass) else c
                rest = np.flatnonzero(~known[:-1]).tolist()
                for i in rest:
                    c[i] = of[x.clustered + suffix_of(words[i], x.suffixes)]
                if end < 0:
                    c[-1] = end_class
                before = np.concatenate([[end_class], c[:-1]])
                here = known.copy()
                here[-1] = True
                share = float(logs[at[known]].sum())
                tail = Counter(zip([words[i] for i in rest], before[rest].tolist(), c[rest].tolist()))
                out["n_tokens"].append(len(at))
                out["n_known"].append(int(known.sum()))
                out["base"].append(share - len(at) * base)
                out["score"].append(share + float(steps[before[here], own[here]].sum()))
                for k, i in (("words", 0), ("befores", 1), ("owns", 2)):
                    out[k].append([key[i] for key in tail])
                out["times"].append(list(tail.values()))
            yield {"doc_id": b.column(0), "held_out": b.column(2)} | out

    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, base double, score double, words array<binary>, befores array<int>, owns array<int>, times array<long>"
    first = saved(arrow_rows(docs.select("doc_id", "text", "held_out"), run, schema).withColumn("row", F.monotonically_increasing_id()), "scores")
    tail = first.where(F.size("words") > 0).select("row", F.explode(F.arrays_zip("words", "befores", "owns", "times")).alias("t")).select("row", F.col("t.words").alias("word"), F.col("t.befores").alias("before"), F.col("t.owns").alias("own"), F.col("t.times").alias("times"))
    met = tail.join(model["counts"], "word", "left")
    step = F.element_at(F.lit(steps.ravel().tolist()), F.col("before") * classes + F.coalesce("class", "own") + 1)
    share = F.coalesce(F.log10(F.col("c") + 1.0), F.lit(0.0))
    found = met.groupBy("row").agg(F.sum(F.when(F.col("c").isNotNull(), F.col("times")).otherwise(0)).alias("more"), F.sum(F.col("times") * share).alias("base_more"), F.sum(F.col("times") * (share + step)).alias("score_more"))
    joined = first.drop("words", "befores", "owns", "times").join(found, "row", "left")
    plus = lambda a, b, zero: (F.col(a) + F.coalesce(b, F.lit(zero)))
    return joined.select("row", "doc_id", "held_out", "n_tokens", plus("n_known", "more", 0).alias("n_known"), plus("base", "base_more", 0.0).alias("base_score"), plus("score", "score_more", 0.0).alias("score"))


def with_fold(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    rows = two(docs, id_col, text_col)
    return rows.withColumn("held_out", held_out(rows.doc_id))


def perplexity(scores: DataFrame) -> DataFrame:
    """(held_out, n_tokens, base_perplexity, perplexity)."""
    n = F.sum("n_tokens")
    return scores.groupBy("held_out").agg(n.alias("n_tokens"), F.pow(F.lit(10.0), -F.sum("base_score") / n).alias("base_perplexity"), F.pow(F.lit(10.0), -F.sum("score") / n).alias("perplexity"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = with_fold(read_table(spark, sf_dir, "documents"))
    model = train(docs.where(~F.col("held_out")))
    return score(docs, model).withColumn("train_tokens", F.lit(model["n"]).cast("long")).drop("row")
