"""Keywords of names, and expressive-type mentions of values; all as columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .. import ship

#: Patterns of the types that have one; fixed values.
PATTERNS = {
    "Email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+",
    "Url": r"https?://[^\s<>\"']+",
    "Ip": r"\b[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\b",
    "Date": r"\b[0-9]{4}-[0-9]{2}-[0-9]{2}\b",
    "Phone": r"\+[0-9]{1,3} \([0-9]{3}\) [0-9]{3}-[0-9]{4}",
}
#: A value that is a number as a whole; for profiles of properties, not for texts.
NUMBER = r"^-?[0-9]+(?:\.[0-9]+)?(?:[eE][-+]?[0-9]+)?$"


def tokens(name: Column) -> Column:
    """Keywords of a camelCase, snake_case or spaced name, in lower case."""
    spaced = F.regexp_replace(F.regexp_replace(name, r"([a-z0-9])([A-Z])", "$1 $2"), r"([A-Z]+)([A-Z][a-z])", "$1 $2")
    return F.filter(F.split(F.lower(F.regexp_replace(spaced, r"[^A-Za-z0-9]+", " ")), " "), lambda w: w != "")


def dictionary_pattern(words: list[str]) -> str:
    """A pattern for the words of a dictionary of bounded size, longest first."""
    import re

    return r"\b(?:" + "|".join(re.escape(w) for w in sorted(words, key=lambda w: (-len(w), w))) + r")\b"


def found(text: Column, types: dict[str, str]) -> Column:
    """Map from type to the array of its mentions in a text; types without a mention are left out, null texts have none."""
    pairs = [F.struct(F.lit(t).alias("t"), F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(p), F.lit(0)).alias("m")) for t, p in sorted(types.items())]
    return F.map_from_entries(F.filter(F.array(*pairs), lambda s: F.size(s["m"]) > 0))


def profile(text: Column, types: dict[str, str]) -> Column:
    """A text's profile: its length, and for each type the number and total length of its mentions."""
    m = found(text, types)
    return F.struct(
        F.length(F.coalesce(text, F.lit(""))).cast("long").alias("length"),
        F.transform_values(m, lambda k, v: F.size(v).cast("long")).alias("count"),
        F.transform_values(m, lambda k, v: F.aggregate(v, F.lit(0).cast("long"), lambda a, s: a + F.length(s))).alias("total"),
    )


def mentions(df: DataFrame, key: str, col: str, types: dict[str, str]) -> DataFrame:
    """(key, etype, start, len) of every mention, start counted from 0; of overlapping mentions of any types the longest stays, then the first.

    Offsets need a matcher that tells them, so this runs in Arrow batches; counts and lengths alone do not (`profile`).
    """
    import pyarrow as pa

    ship(df.sparkSession)

    def run(batches):
        import re
        from bisect import bisect_left

        compiled = [(t, re.compile(p)) for t, p in sorted(types.items())]
        for b in batches:
            out = []
            for k, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                spans = sorted(((m.start(), m.end(), t) for t, p in compiled for m in p.finditer(x or "") if m.end() > m.start()), key=lambda s: (s[0] - s[1], s[0], s[2]))
                taken: list[tuple[int, int, str]] = []
                for s in spans:  # taken ones are in order and apart: only the neighbours can overlap
                    i = bisect_left(taken, s)
                    if (i == 0 or taken[i - 1][1] <= s[0]) and (i == len(taken) or taken[i][0] >= s[1]):
                        taken.insert(i, s)
                out += [(k, t, a, z - a) for a, z, t in taken]
            if out:
                c = list(zip(*out))
                yield pa.RecordBatch.from_arrays([pa.array(c[0], pa.string()), pa.array(c[1], pa.string()), pa.array(c[2], pa.int32()), pa.array(c[3], pa.int32())], names=["key", "etype", "start", "len"])

    return df.select(F.col(f"`{key}`").cast("string"), F.col(f"`{col}`").cast("string")).mapInArrow(run, "key string, etype string, start int, len int")


def collection_profile(df: DataFrame, group: list[str], text: str, types: dict[str, str]) -> DataFrame:
    """(group..., etype, n, len, total): sums of the texts' profiles for each group; total is the length of all its texts. One aggregation, begun within tasks."""
    p = df.select(*group, profile(F.col(f"`{text}`"), types).alias("p"))
    per = [F.struct(F.lit(t).alias("etype"), F.coalesce(F.try_element_at("p.count", F.lit(t)), F.lit(0).cast("long")).alias("n"), F.coalesce(F.try_element_at("p.total", F.lit(t)), F.lit(0).cast("long")).alias("len")) for t in sorted(types)]
    x = p.select(*group, F.col("p.length").alias("length"), F.explode(F.array(*per)).alias("e"))
    return x.groupBy(*group, F.col("e.etype").alias("etype")).agg(F.sum("e.n").alias("n"), F.sum("e.len").alias("len"), F.sum("length").alias("total"))
