"""Similarity of names by word vectors, and of a property's values to a range of types."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import ship

#: Axes of the bundled lexicon, and words along each with how far they go; fixed values, made for this library.
AXES = ("person", "place", "organization", "work", "event", "product", "money", "date", "contact", "identifier", "quantity")
LEXICON = {
    "person": "person human people user author customer buyer seller actor student researcher birthday gender age nationality",
    "place": "place country city region nation address location river continent street",
    "organization": "organization company supplier firm department conference university shop",
    "work": "work creative document paper book article title abstract text page language message conversation",
    "event": "event order session visit action status priority",
    "product": "product part item brand type container size",
    "money": "price cost amount balance discount tax money total",
    "date": "date time year day month",
    "contact": "mail email phone url website fax",
    "identifier": "id key name label identifier code number",
    "quantity": "quantity count score value quality level",
}
#: All words of the lexicon, which names can be taken apart into.
VOCABULARY = tuple(w for words in LEXICON.values() for w in words.split())


def vectors() -> list[tuple[str, list[float]]]:
    """One axis for each family of words, and a small part of the next axis so that words of a family differ."""
    rows = []
    for i, axis in enumerate(AXES):
        words = LEXICON[axis].split()
        for k, w in enumerate(words):
            v = [0.0] * len(AXES)
            v[i], v[(i + 1) % len(AXES)] = 1.0, round(0.3 * k / len(words), 3)
            rows.append((w, v))
    return rows


def lexicon(spark: SparkSession) -> DataFrame:
    """(word, vector) of the bundled words."""
    return spark.createDataFrame(vectors(), "word string, vector array<float>")


def segments(words: Column, known: tuple[str, ...] = VOCABULARY) -> Column:
    """Keywords taken apart into known words, a plural s apart, where these make up the whole of a keyword; others stay."""
    if not known:
        return words
    one = "(" + "|".join(sorted(known, key=lambda w: (-len(w), w))) + ")(?:s$)?"
    return F.flatten(F.transform(words, lambda w: F.when(F.regexp_like(w, F.lit(f"^({one})+$")), F.regexp_extract_all(w, F.lit(one), F.lit(1))).otherwise(F.array(w))))


def word2vec(df: DataFrame, col: str, size: int = 32, least: int = 2, seed: int = 7) -> DataFrame:
    """(word, vector) trained on the words of a text column."""
    from pyspark.ml.feature import Word2Vec

    words = df.select(F.split(F.lower(F.coalesce(F.col(f"`{col}`"), F.lit(""))), r"\s+").alias("w"))
    return _vectors(Word2Vec(vectorSize=size, minCount=least, inputCol="w", outputCol="v", seed=seed).fit(words))


def _vectors(model) -> DataFrame:
    from pyspark.ml.functions import vector_to_array

    return model.getVectors().select("word", vector_to_array("vector", "float32").alias("vector"))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def cosine(a: Column, b: Column) -> Column:
    """0 where a vector is zero."""
    n = F.sqrt(dot(a, a) * dot(b, b))
    return F.when(n > 0, dot(a, b) / n).otherwise(0.0)


#: Names in a block of `words`; a pair of blocks is multiplied out at once.
BLOCK = 500


def words(a: DataFrame, b: DataFrame, vectors: DataFrame, normalize: str = "sum", equal_is_one: bool = True) -> DataFrame:
    """(a, b, sim) of all names of a against all of b (columns name, words): the sum (or 'mean') of their keywords' pairwise cosines. Unknown words are zero vectors, but equal words count 1.

    Each name's keywords are gathered in its row, rows are packed in blocks, and each pair of blocks is one product of matrices, so pairs of names are made once and never shuffled.
    """
    spark = a.sparkSession
    ship(spark)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def side(df, n):
        rows = df.select(F.col("name").alias(n), F.explode("words").alias("w")).join(vectors, F.col("w") == F.col("word"), "left")
        rows = rows.groupBy(n).agg(F.collect_list(F.struct("w", F.coalesce("vector", F.array().cast("array<float>")).alias("v"))).alias("k"))
        return rows.select(n, "k.w", F.col("k.v").cast("array<array<double>>").alias("v")).mapInArrow(_packed, "block binary").withColumnRenamed("block", n).repartition(parts)

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            for x, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                (p, at, pw, pv), (q, to, qw, qv) = _unpacked(x), _unpacked(y)
                if pv.shape[1] and qv.shape[1]:
                    long = np.sqrt(np.outer((pv * pv).sum(1), (qv * qv).sum(1)))
                    sim = np.divide(pv @ qv.T, long, out=np.zeros_like(long), where=long > 0)
                else:  # no word of a block is known
                    sim = np.zeros((len(pw), len(qw)))
                if equal_is_one:
                    sim[pw[:, None] == qw[None, :]] = 1.0
                sim = np.add.reduceat(np.add.reduceat(sim, at, 0), to, 1)
                if normalize != "sum":
                    sim /= np.outer(np.diff([*at, len(pw)]), np.diff([*to, len(qw)]))
                i, j = np.indices(sim.shape)
                yield pa.RecordBatch.from_arrays([p.take(pa.array(i.ravel())), q.take(pa.array(j.ravel())), pa.array(sim.ravel())], names=["a", "b", "sim"])

    return side(a, "a").crossJoin(side(b, "b")).mapInArrow(run, "a string, b string, sim double")


def _packed(batches):
    """Each block of a batch's rows as one value."""
    import pyarrow as pa

    for b in batches:
        for i in range(0, b.num_rows, BLOCK):
            part, out = b.slice(i, BLOCK), pa.BufferOutputStream()
            with pa.ipc.new_stream(out, part.schema) as w:
                w.write_batch(part)
            yield pa.RecordBatch.from_arrays([pa.array([out.getvalue().to_pybytes()], pa.binary())], names=["block"])


def _unpacked(block: bytes):
    """A block's names, where their words begin, the words, and their vectors as rows of a matrix; unknown words are zero."""
    import numpy as np
    import pyarrow as pa

    b = pa.ipc.open_stream(block).read_next_batch()
    names, words, rows = b.column(0).cast(pa.string()), b.column(1).to_pylist(), [v for vs in b.column(2).to_pylist() for v in vs]
    v = np.zeros((len(rows), max(map(len, rows))))
    for k, x in enumerate(rows):
        v[k, :len(x)] = x
    return names, np.cumsum([0, *map(len, words)])[:-1], np.array([w for ws in words for w in ws], object), v


def types(range_types: Column, lengths: Column, total: Column) -> Column:
    """Length of the values' mentions of the types in the range, by the number of those types and the length of all values."""
    hit = F.aggregate(range_types, F.lit(0.0), lambda s, t: s + F.coalesce(F.try_element_at(lengths, t), F.lit(0)).cast("double"))
    return F.when((F.size(range_types) > 0) & (total > 0), hit / (F.size(range_types) * total)).otherwise(0.0)
