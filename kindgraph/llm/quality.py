"""Quality rules by robust multivariate outliers (operator 8).

Base rules count words, symbols, repeated lines and repeated 8-word windows over whole texts. What passes them
gets a vector of transformed statistics. For each language and source, for each language, and for all rows the minimum covariance determinant is
estimated: from four deterministic starts (medians with absolute deviations, all rows' moments, the correlations of bounded scores, and spatial
signs) concentration steps keep the `share` of rows that lie nearest and estimate from them anew; of what the starts lead to, the estimate with the least determinant is
taken. A last step estimates from all rows within its 97.5 % contour. A document goes if its squared Mahalanobis distance is over the chi-squared quantile `keep`.

No size switches the method: the estimate of a source counts with its rows, besides `borrowed` rows of the estimate of its language, and that besides as many of the
estimate of all rows. So a source of one document is judged by its language, and a large one by itself, and in between the weight moves with the number of rows.

No step gathers rows: a vector's coordinates are whole numbers (thousandths), so sums of products over a
group are exact in 64-bit integers, in any order, and medians count a bounded number of values. A concentration step is one
aggregation into at most `BINS` bins of distance for each group and start; of the bin that holds the last row of the
share, rows count by the fraction that is needed, so every start keeps the same weight and determinants compare. Parameters are joined to rows by language, source and a
salt, so a hot source lies in many tasks. A variance has a floor for each coordinate, which the determinant includes, so a coordinate that hardly varies in a group rejects by size, not by rarity.

Null texts have no words. Null language and source are the empty one. Repeated rows count each.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_rows, read_table, saved, utf8

#: Characters that count as symbols.
SYMBOLS = b"#*$%&|<>"
#: Statistics of the vector, and the floor of each one's standard deviation.
FEATURES = {"f_words": 0.5, "f_word_length": 0.08, "f_symbols": 0.4, "f_marks": 0.25, "f_capitals": 0.4, "f_new_words": 0.2}
SCALE, BINS, SALTS = 1000, 512, 32
_COLUMNS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, " + ", ".join(f"{f} int" for f in FEATURES)


def repeat_words(ids: np.ndarray, width: int = 8) -> int:
    """Words within windows that occur more than once in ids, the first occurrence included."""
    n = len(ids) - width + 1
    if n < 2:
        return 0
    with np.errstate(over="ignore"):
        h = np.zeros(n, np.uint64)
        for j in range(width):
            h = h * np.uint64(0x9E3779B97F4A7C15) + (ids[j:j + n].astype(np.uint64) + np.uint64(1)) * np.uint64(0xC2B2AE3D27D4EB4F)
    order = np.argsort(h, kind="stable")
    same = h[order[1:]] == h[order[:-1]]
    if not same.any():
        return 0
    rows = np.lib.stride_tricks.sliding_window_view(ids, width)
    at = np.flatnonzero(same)
    if (rows[order[at]] == rows[order[at + 1]]).all():
        found = np.unique(np.concatenate([order[at], order[at + 1]]))
    else:  # different windows with one hash: count them as they are
        count: dict[bytes, int] = {}
        keys = [r.tobytes() for r in rows]
        for k in keys:
            count[k] = count.get(k, 0) + 1
        found = np.array([i for i, k in enumerate(keys) if count[k] > 1])
    cover = np.zeros(len(ids) + 1, np.int64)
    np.add.at(cover, found, 1)
    np.add.at(cover, found + width, -1)
    return int((np.cumsum(cover)[:-1] > 0).sum())


def statistics(text: bytes) -> tuple[int, ...]:
    """The five counts of a text and its vector in thousandths."""
    words = text.split()
    n = len(words)
    if not n:
        return (0,) * (5 + len(FEATURES))
    c = np.bincount(np.frombuffer(text, np.uint8), minlength=256)
    chars = len(text) - int(c[9:14].sum() + c[32]) - int(c[128:192].sum())
    symbols = int(sum(c[b] for b in SYMBOLS))
    lines = [x for x in text.split(b"\n") if x.strip()]
    number = {w: i for i, w in enumerate(dict.fromkeys(words))}
    repeats = repeat_words(np.fromiter(map(number.__getitem__, words), np.int64, n)) if len(number) < n else 0
    capitals, small = int(c[65:91].sum()), int(c[97:123].sum())
    marks = int(c[33:48].sum() + c[58:65].sum() + c[91:97].sum() + c[123:127].sum())
    # the share of new words falls with length, as a power of it
    vector = (math.log(n), math.log(chars / n), math.log(symbols / n + 0.02), math.log(marks / n + 0.05), math.log((capitals + 1) / (small + capitals + 20)), math.log(len(number) / n) + 0.1 * math.log(n))
    return (n, chars, symbols, len(lines) - len(set(lines)), repeats, *(round(SCALE * x) for x in vector))


def measured(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """(doc_id, lang, source, counts, vector, base_failed) of every whole text."""
    name = lambda c: F.coalesce(F.col(f"`{c}`").cast("string"), F.lit(""))
    rows = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), name(lang_col).alias("lang"), name(source_col).alias("source"), F.col(f"`{text_col}`").cast("string").alias("text"))
    names = [x.split()[0] for x in _COLUMNS.split(", ")]

    def run(batches):
        for b in batches:
            got = list(zip(*map(statistics, utf8(b.column(3))))) or [()] * len(names)
            yield {"doc_id": b.column(0), "lang": b.column(1), "source": b.column(2)} | dict(zip(names, map(list, got)))

    return arrow_rows(rows, run, "doc_id long, lang string, source string, " + _COLUMNS).withColumn("base_failed", F.expr("n_words < 20 or 100 * n_repeat_words > 30 * n_words"))


def chi2_cdf(x: float, p: int) -> float:
    """For an even number of degrees of freedom."""
    term = total = 1.0
    for k in range(1, p // 2):
        term *= x / 2 / k
        total += term
    return 1 - math.exp(-x / 2) * total


def chi2_quantile(q: float, p: int) -> float:
    low, high = 0.0, 1000.0
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if chi2_cdf(mid, p) < q else (low, mid)
    return high


P = len(FEATURES)
_PAIRS = [(i, j) for i in range(P) for j in range(i, P)]
_NAMES = list(FEATURES)


def _distance():
    """The squared distance as a column, from a group's center and inverse."""
    diff = [F.col(f) / SCALE - F.col("center")[i] for i, f in enumerate(_NAMES)]
    return sum(((1 if i == j else 2) * F.col("inverse")[k] * diff[i] * diff[j] for k, (i, j) in enumerate(_PAIRS)), F.lit(0.0))


def _moments() -> list:
    return [F.count("*").alias("n"), F.array(*[F.sum(F.col(f).cast("long")) for f in _NAMES]).alias("s1"), F.array(*[F.sum(F.col(_NAMES[i]).cast("long") * F.col(_NAMES[j])) for i, j in _PAIRS]).alias("s2")]


_FLOOR = np.diag([v * v for v in FEATURES.values()])
_FIT = "grp string, start int, center array<double>, inverse array<double>, logdet double"


def levels():
    return F.array(F.lit("[]"), F.to_json(F.array("lang")), F.to_json(F.array("lang", "source")))


def _square(upper) -> np.ndarray:
    out = np.zeros((P, P))
    for (i, j), x in zip(_PAIRS, upper):
        out[i, j] = out[j, i] = x
    return out


def _parameters(g, start: int, center: np.ndarray, cov: np.ndarray) -> tuple:
    """A row of _FIT."""
    cov = cov + _FLOOR
    inv = np.linalg.inv(cov)
    return g, start, center.tolist(), [float(inv[i, j]) for i, j in _PAIRS], float(np.linalg.slogdet(cov)[1])


def _moments_of(n, s1, s2) -> tuple[np.ndarray, np.ndarray]:
    """Mean and covariance from weight and sums; in Python's numbers, as the sums may be large."""
    cov = [(float(x) - float(s1[i]) * float(s1[j]) / n) / max(n - 1, 1) if isinstance(x, float) else (int(x) - int(s1[i]) * int(s1[j]) / int(n)) / max(int(n) - 1, 1) for (i, j), x in zip(_PAIRS, s2)]
    return np.array([float(x) / n for x in s1]) / SCALE, _square(cov) / SCALE**2


def _mapped(df: DataFrame, make, schema: str) -> DataFrame:
    """make(row) gives a list of rows of the schema; for tables of a row for each group."""
    names = [x.split()[0] for x in schema.split(", ")]

    def run(frames):
        for pdf in frames:
            yield pd.DataFrame([x for r in pdf.itertuples(index=False) for x in make(r)], columns=names)

    return df.mapInPandas(run, schema)


def _starts(r) -> list[tuple]:
    med, sd = np.array(r.med) / SCALE, np.sqrt((np.array(r.mad) * 1.4826 / SCALE) ** 2 + np.diag(_FLOOR))
    mean, cov = _moments_of(r.n, [int(x) for x in r.s1], [int(x) for x in r.s2])
    n = max(int(r.n), 1)
    t1 = np.array([int(x) for x in r.t1]) / n / SCALE
    tanh = _square([int(x) / n / SCALE**2 for x in r.t2]) - np.outer(t1, t1)
    width = np.sqrt(np.maximum(np.diag(tanh), 1e-6))
    corr = tanh / np.outer(width, width)
    np.fill_diagonal(corr, 1.0)
    sign = _square([int(x) / n / SCALE**2 for x in r.u2]) * P
    return [_parameters(r.grp, k, c, v) for k, (c, v) in enumerate([(med, np.diag(sd**2)), (mean, cov), (med, corr * np.outer(sd, sd)), (med, sign * np.outer(sd, sd))])]


def with_parameters(rows: DataFrame, of: DataFrame, parameters: DataFrame) -> DataFrame:
    """rows (lang, source, salt, ...) with the parameters (grp, ...) of each of their groups; of: (lang, source, grp)."""
    wide = of.join(parameters, "grp").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.join(wide, ["lang", "source", "salt"])


def estimates(rows: DataFrame, share: float = 0.75, steps: int = 4) -> tuple[DataFrame, DataFrame]:
    """Over rows (lang, source, salt, vector): (grp, n, s1, s2), the moments within the contour of each group's estimate; and the estimates before that, by start and with the one taken marked."""
    of = saved(rows.select("lang", "source").distinct().select("lang", "source", F.explode(levels()).alias("grp")), "groups")
    leveled = rows.select(F.explode(levels()).alias("grp"), *_NAMES)
    med = saved(leveled.groupBy("grp").agg(F.array(*[F.percentile(f, 0.5) for f in _NAMES]).alias("med")), "medians")
    x = with_parameters(rows, of, med)
    mad = saved(x.groupBy("grp").agg(F.array(*[F.percentile(F.abs(F.col(f) - F.col("med")[i]), 0.5) for i, f in enumerate(_NAMES)]).alias("mad")).join(med, "grp"), "deviations")
    x = with_parameters(rows, of, mad)
    z = [(F.col(f) - F.col("med")[i]) / SCALE / F.sqrt(F.pow(F.col("mad")[i] * 1.4826 / SCALE, 2) + v * v) for i, (f, v) in enumerate(FEATURES.items())]
    x = x.withColumns({f"z{i}": c for i, c in enumerate(z)})
    norm = F.greatest(F.sqrt(sum((F.col(f"z{i}") * F.col(f"z{i}") for i in range(P)), F.lit(0.0))), F.lit(1e-9))
    x = x.withColumns({f"t{i}": F.round(F.tanh(F.col(f"z{i}")) * SCALE).cast("long") for i in range(P)} | {f"u{i}": F.round(F.col(f"z{i}") / norm * SCALE).cast("long") for i in range(P)})
    products = lambda a: F.array(*[F.sum(F.col(f"{a}{i}") * F.col(f"{a}{j}")) for i, j in _PAIRS])
    sums = x.groupBy("grp").agg(*_moments(), F.array(*[F.sum(f"t{i}") for i in range(P)]).alias("t1"), products("t").alias("t2"), products("u").alias("u2"))
    fit = saved(_mapped(sums.join(mad, "grp"), _starts, _FIT), "mcd")
    factor = share / chi2_cdf(chi2_quantile(share, P), P + 2)
    for _ in range(steps):
        near = with_parameters(rows, of, fit).withColumn("d2", _distance())
        bins = near.groupBy("grp", "start", F.least(F.floor(64 * F.log1p("d2")), F.lit(BINS - 1)).cast("int").alias("bin")).agg(*_moments())
        fit = saved(_mapped(_nearest(bins, share), lambda r: [_parameters(r.grp, r.start, *(v * f for v, f in zip(_moments_of(float(r.n), r.s1, r.s2), (1.0, factor))))], _FIT), "mcd")
    fit = saved(fit.join(fit.groupBy("grp").agg(F.min(F.struct("logdet", "start")).alias("b")).select("grp", F.col("b.start").alias("taken")), "grp").withColumn("taken", F.col("start") == F.col("taken")), "mcd")
    near = with_parameters(rows, of, fit.where("taken")).withColumn("d2", _distance())
    return saved(near.where(F.col("d2") <= chi2_quantile(0.975, P)).groupBy("grp").agg(*_moments()), "mcd-moments"), fit


def _nearest(bins: DataFrame, share: float) -> DataFrame:
    """Weight and sums of the nearest share of each group's rows, by start; of the last bin a fraction."""
    cell = F.struct("bin", "n", "s1", "s2")
    listed = bins.groupBy("grp", "start").agg((F.sum("n") * share).alias("need"), F.sort_array(F.collect_list(cell)).alias("bins"))  # at most BINS for each group and start
    none = lambda k: F.array_repeat(F.lit(0.0), k)
    zero = F.struct(F.lit(0.0).alias("n"), none(P).alias("s1"), none(len(_PAIRS)).alias("s2"))

    def add(acc, c):
        w = F.least(F.lit(1.0), (F.col("need") - acc["n"]) / c["n"])
        plus = lambda k: F.zip_with(acc[k], c[k], lambda a, b: a + w * b)
        return F.when(acc["n"] < F.col("need"), F.struct((acc["n"] + w * c["n"]).alias("n"), plus("s1").alias("s1"), plus("s2").alias("s2"))).otherwise(acc)

    return listed.select("grp", "start", F.aggregate("bins", zero, add).alias("t")).select("grp", "start", "t.n", "t.s1", "t.s2")


def combined(borrowed: float):
    """A row's parameters from the moments of its three levels, each counting with its rows besides `borrowed` rows of the level above."""
    factor = 0.975 / chi2_cdf(chi2_quantile(0.975, P), P + 2)

    def make(r) -> list[tuple]:
        center, cov, known = None, None, False
        for n, s1, s2 in ((r.n0, r.s10, r.s20), (r.n1, r.s11, r.s21), (r.n2, r.s12, r.s22)):
            if n is None or n != n or n < 1:  # nothing within the contour
                continue
            own, spread = _moments_of(int(n), s1, s2)
            spread = spread * factor
            if not known:
                center, cov, known = own, spread, True
                continue
            both, off = n + borrowed, own - center
            center, cov = (n * own + borrowed * center) / both, (n * spread + borrowed * cov + n * borrowed / both * np.outer(off, off)) / both
        if not known:
            return []
        return [(r.lang, r.source, *_parameters("", 0, center, cov)[2:4])]

    return make


def judged(docs: DataFrame, share: float = 0.75, keep: float = 0.999999, steps: int = 4, borrowed: float = 100.0, **cols) -> DataFrame:
    """(doc_id, lang, source, counts, base_failed, distance2, kept) for every document."""
    rows = measured(docs, **cols)
    rows = saved(rows.withColumn("salt", F.pmod(F.xxhash64("doc_id", *_NAMES), F.lit(SALTS)).cast("int")), "text-statistics")
    clean = rows.where(~F.col("base_failed"))
    moments, _ = estimates(clean.select("lang", "source", "salt", *_NAMES), share, steps)
    of = clean.select("lang", "source").distinct()
    for k in range(3):
        of = of.withColumn("grp", levels()[k]).join(moments.select("grp", *[F.col(c).alias(f"{c}{k}") for c in ("n", "s1", "s2")]), "grp", "left").drop("grp")
    fit = saved(_mapped(of, combined(borrowed), "lang string, source string, center array<double>, inverse array<double>"), "mcd")
    wide = fit.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    found = rows.join(wide, ["lang", "source", "salt"], "left").withColumn("distance2", F.when(~F.col("base_failed"), _distance()))
    verdict = F.coalesce(F.col("distance2") <= chi2_quantile(keep, P), F.lit(True))
    return found.select("doc_id", "lang", "source", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "distance2", (~F.col("base_failed") & verdict).alias("kept"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(read_table(spark, sf_dir, "documents")).drop("lang", "source")
