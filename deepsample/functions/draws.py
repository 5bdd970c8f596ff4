"""Replayable draws: a hash of (seed, tag, key) stands for a uniform number, so a sample is a filter or a top-n, not a state.

md5 keys are equal in any SQL engine; xxhash64 keys are several times cheaper and serve where no twin is needed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

SEED = 42
_TWO_52 = float(1 << 52)


def draw_key(seed: int, tag: str, *key: Column | str, algo: str = "md5") -> Column:
    """Uniform in [0, 1)."""
    cols = [F.col(k) if isinstance(k, str) else k for k in key]
    text = F.concat_ws(":", F.lit(str(seed)), F.lit(tag), *[c.cast("string") for c in cols])
    if algo == "md5":
        return F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("long") / F.lit(_TWO_52)
    if algo == "xxhash64":
        return F.shiftrightunsigned(F.xxhash64(text), 12) / F.lit(_TWO_52)
    raise ValueError(f"unknown algorithm {algo}")


def key_sql(seed: int, tag: str, key: str) -> str:
    """The same number in DuckDB."""
    return f"(('0x' || substr(md5(concat_ws(':', '{seed}', '{tag}', {key})), 1, 13))::bigint / 4503599627370496.0::double)"


def srs(frame: DataFrame, n: int, seed: int = SEED, tag: str = "srs", key: str = "key", replace: bool = False, oversample: float | None = None, rows: int | None = None, algo: str = "md5") -> DataFrame:
    """n records in draw order (draw_no from 1), with or without replacement.

    Without replacement this is a top-n by draw key: each task keeps n rows, nothing is sorted in full. With
    `oversample` and a known row count, a Bernoulli prefilter on the key comes first, widened until it holds n rows. With replacement, n uniforms pick positions in
    the key order by an equi-join; only the key column is ranked, by bins, so no task sees all rows.
    """
    if not replace:
        u = draw_key(seed, tag, key, algo=algo)
        keyed = frame.withColumn("draw_key", u)
        if oversample and rows:
            share, kept = oversample * n / rows, keyed
            while share < 1.0:
                kept = keyed.where(F.col("draw_key") < share)
                if kept.count() >= n:
                    break
                share, kept = 2 * share, keyed  # too few, as chance has it: a wider range holds them, or the whole does
            keyed = kept
        top = keyed.orderBy("draw_key", key).limit(n)
        return top.withColumn("draw_no", F.row_number().over(Window.orderBy("draw_key", key)))  # at most n rows
    ranked = global_rank(frame, F.col(key), [key], "position")
    total = frame.agg(F.count(F.lit(1)).alias("n_rows"))
    spark = frame.sparkSession
    picks = spark.range(1, n + 1).select(F.col("id").cast("int").alias("draw_no")).withColumn("draw_key", draw_key(seed, tag, "draw_no", algo=algo))
    at = picks.crossJoin(total).select("draw_no", "draw_key", (F.floor(F.col("draw_key") * F.col("n_rows")) + 1).cast("long").alias("position"))
    return ranked.join(F.broadcast(at), "position").drop("position")  # n rows, fixed by the caller


def _rising(value: Column, kind: str) -> Column:
    """A double that does not fall where the value rises: for strings, of their first six bytes."""
    if kind in ("string", "binary"):
        return F.conv(F.rpad(F.hex(F.substring(value.cast("binary"), 1, 6)), 12, "0"), 16, 10).cast("double")
    return value.cast("timestamp").cast("double") if kind == "date" else value.cast("double")


def _bin(value: Column, edges: list[float]) -> Column:
    """How many of the rising edges are up to the value, by halves: log2 of their number comparisons a row."""

    def of(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(value < edges[mid], of(low, mid)).otherwise(of(mid + 1, high))

    return of(0, len(edges))


def global_rank(frame: DataFrame, value: Column, ties: list[str], name: str, n_bins: int = 128) -> DataFrame:
    """1-based rank by (value, ties) without a single-partition window.

    Bins between approximate quantiles of the value are ranked inside and offset by the sizes of the bins before them, so
    however skewed the value is, a bin holds about 1 / n_bins of the rows (or the rows of one value). Nulls come first.
    """
    kind = frame.select(value.alias("v")).schema["v"].dataType.simpleString()
    valued = frame.withColumn("__v", _rising(value, kind))
    edges = valued.agg(F.percentile_approx("__v", [i / n_bins for i in range(1, n_bins)], 20 * n_bins)).first()[0]  # fewer than n_bins numbers
    binned = valued.withColumn("__bin", F.when(F.col("__v").isNull(), -1).otherwise(_bin(F.col("__v"), sorted(set(edges or [])))))
    sizes = binned.groupBy("__bin").agg(F.count(F.lit(1)).alias("__n"))
    before = sizes.select("__bin", F.coalesce(F.sum("__n").over(Window.orderBy("__bin").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    inside = F.row_number().over(Window.partitionBy("__bin").orderBy("__v", *ties))
    return binned.join(F.broadcast(before), "__bin").withColumn(name, (F.col("__before") + inside).cast("long")).drop("__bin", "__before", "__v")
