"""Baselines: plain random sampling, and estimators that need prior knowledge of the distribution."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deepsample.functions.draws import SEED, draw_key, srs
from deepsample.sources.hidden import HiddenSource, is_hit

from . import drilldown, estimators


def srs_estimate(source: HiddenSource, n: int, seed: int = SEED, mode: str = "ideal", n_walks: int | None = None) -> DataFrame:
    """avg, max and min of n random records: ideal draws, or the first n accepted walks."""
    if mode == "ideal":
        draws = srs(source.frame(), n, seed)
    else:
        draws = drilldown.reject(drilldown.walks(source, n_walks or 40 * n, seed)).orderBy("walk").limit(n)
    return estimators.est_mean(draws).unionByName(estimators.est_max(draws)).unionByName(estimators.est_min(draws))


def stratified_srs(source: HiddenSource, strata: str, per_stratum: int, seed: int = SEED) -> DataFrame:
    """AVG with per_stratum draws in each stratum; needs the strata and their sizes beforehand."""
    frame = source.frame()
    u = draw_key(seed, "stratified", "key")
    drawn = frame.withColumn("__r", F.row_number().over(Window.partitionBy(strata).orderBy(u, "key"))).where(F.col("__r") <= per_stratum)
    sizes = frame.groupBy(strata).agg(F.count(F.lit(1)).alias("n_h"))
    means = drawn.groupBy(strata).agg((F.sum("y").cast("double") / F.count("y")).alias("m"))
    return means.join(sizes, strata).agg((F.sum(F.col("m") * F.col("n_h")) / F.sum("n_h")).alias("estimate"))


def outlier_index(source: HiddenSource, eta, n: int, seed: int = SEED) -> DataFrame:
    """AVG from an index of all records beyond the limit and a sample of the rest; needs the index."""
    frame = source.frame()
    hit = is_hit(F.col("y"), eta)
    kept = frame.agg(F.sum(F.when(hit, F.col("y"))).cast("double").alias("out_sum"), F.count_if(hit).alias("out_n"), F.count(F.lit(1)).alias("n"))
    rest = srs(frame.where(~hit), n, seed, tag="outlier").agg((F.sum("y").cast("double") / F.count("y")).alias("m"))
    return kept.crossJoin(F.broadcast(rest)).select(((F.coalesce("out_sum", F.lit(0.0)) + F.coalesce("m", F.lit(0.0)) * (F.col("n") - F.col("out_n"))) / F.col("n")).alias("estimate"))


def density_biased(source: HiddenSource, n: int, power: float = 0.5, seed: int = SEED) -> DataFrame:
    """AVG from Poisson sampling with chances proportional to the cell size to a power; needs the cell sizes."""
    frame, cols = source.frame(), source.cell_columns
    cells = frame.groupBy(*cols).agg(F.count(F.lit(1)).alias("c"))
    weight = F.pow(F.col("c").cast("double"), F.lit(power - 1.0))
    total = cells.agg(F.sum(F.col("c") * weight).alias("w"))
    chance = F.least(F.lit(1.0), n * weight / F.col("w"))
    drawn = frame.join(cells, cols).crossJoin(F.broadcast(total)).withColumn("p", chance).where(draw_key(seed, "density", "key") < F.col("p"))
    return drawn.agg((F.sum(F.col("y").cast("double") / F.col("p")) / F.sum(1 / F.col("p"))).alias("estimate"))


def histogram_avg(source: HiddenSource, bins: int = 20) -> DataFrame:
    """AVG from an equal-width histogram of the measure: bin middles weighted by their counts."""
    frame = source.frame().select(F.col("y").cast("double").alias("y"))
    ends = frame.agg(F.min("y").alias("lo"), F.max("y").alias("hi"))
    width = (F.col("hi") - F.col("lo")) / bins
    binned = frame.crossJoin(F.broadcast(ends)).withColumn("b", F.when(width > 0, F.least(F.lit(bins - 1), F.floor((F.col("y") - F.col("lo")) / width))).otherwise(0))
    middles = binned.groupBy("b", "lo", "hi").agg(F.count(F.lit(1)).alias("c"))
    return middles.agg((F.sum((F.col("lo") + (F.col("b") + 0.5) * width) * F.col("c")) / F.sum("c")).alias("estimate"))
