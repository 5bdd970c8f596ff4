"""Where results go, and layouts that make a sample a pruned read at scale."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deepsample.functions.draws import SEED, draw_key

from .hidden import HiddenSource


def write_estimates(estimates: DataFrame, path: str, format: str = "parquet", by: str = "method") -> None:
    """Estimates partitioned by method; "csv" for curves, "noop" to time a plan."""
    if format == "noop":
        estimates.write.format("noop").mode("overwrite").save()
        return
    flat = estimates.select(*[F.to_json(c).alias(c) if format == "csv" and t.startswith(("map", "struct", "array")) else F.col(c) for c, t in estimates.dtypes])
    flat.write.mode("overwrite").partitionBy(by).option("header", True).format(format).save(path)


def materialize(source: HiddenSource, path: str, by: str = "draw", seed: int = SEED, buckets: int = 64) -> None:
    """Write a source once in the order its samplers read it.

    by="draw": range-sorted by draw key, so the first n draws touch the first files only (min/max of draw_key prune the rest).
    by="inputs": range-sorted by the inputs, so one sub-space or one neighbourhood is a pruned read. One range shuffle each.
    """
    frame = source.frame()
    if by == "draw":
        keyed = frame.withColumn("draw_key", draw_key(seed, "srs", "key", algo="xxhash64"))
        keyed.repartitionByRange(buckets, "draw_key").sortWithinPartitions("draw_key").write.mode("overwrite").parquet(path)
    elif by == "inputs":
        cols = source.cell_columns
        frame.repartitionByRange(buckets, *cols).sortWithinPartitions(*cols).write.mode("overwrite").parquet(path)
    else:
        raise ValueError(by)
