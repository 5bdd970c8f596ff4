"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deepsample.sources.hidden import HiddenSource


def truth(source: HiddenSource, by: list[str] = []) -> DataFrame:  # noqa: B006
    """The exact answers: cnt, avg, max, min, sum."""
    y = F.col("y")
    return source.frame().groupBy(*by).agg(F.count(y).alias("cnt"), (F.sum(y).cast("double") / F.count(y)).alias("avg"), F.max(y).cast("double").alias("max"), F.min(y).cast("double").alias("min"), F.sum(y).cast("double").alias("sum"))


def aer(estimate: Column, exact: Column) -> Column:
    """Absolute error rate; null where the exact value is 0."""
    return F.when(exact == 0, None).otherwise(F.abs(estimate - exact) / F.abs(exact))


def with_aer(estimates: DataFrame, exact: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """estimates (.., agg, estimate) with exact and aer; exact is truth() (one row, or one a value of by)."""
    long = exact.select(*by, F.expr("stack(4, 'avg', avg, 'max', max, 'min', min, 'sum', sum) as (agg, exact)"))
    return estimates.join(F.broadcast(long) if not by else long, [*by, "agg"]).withColumn("aer", aer(F.col("estimate"), F.col("exact")))


def skew(source: HiddenSource) -> DataFrame:
    """Moment skewness of the measure; null if it does not vary."""
    y = F.col("y").cast("double")
    return source.frame().agg(F.when(F.var_pop(y) > 0, F.skewness(y)).alias("skew"))


def npe(source: HiddenSource, attrs: list[str] | None = None, kind: str = "ss") -> DataFrame:
    """Proximity error of the measure against inputs: root of variation within cells over variation between them.

    kind "ss" takes sums of squares, "ms" divides each by its degrees of freedom. Only sums, sums of squares and
    counts of cells move.
    """
    cols = [a.cell for a in source.inputs if attrs is None or a.name in attrs]
    y = F.col("y").cast("double")
    cells = source.frame().groupBy(*cols).agg(F.count(y).alias("c"), F.sum(y).alias("s"), F.sum(y * y).alias("ss"))
    got = cells.agg(F.sum("c").alias("n"), F.count(F.lit(1)).alias("m"), F.sum("s").alias("t"), F.sum("ss").alias("tt"), F.sum(F.col("s") * F.col("s") / F.col("c")).alias("b"))
    within, between = F.greatest(F.col("tt") - F.col("b"), F.lit(0.0)), F.col("b") - F.col("t") * F.col("t") / F.col("n")
    if kind == "ms":
        within, between = within / (F.col("n") - F.col("m")), between / (F.col("m") - 1)
    elif kind != "ss":
        raise ValueError(kind)
    return got.select(F.when(between > 0, F.sqrt(within) / F.sqrt(between)).alias("npe"))


def variance(estimates: DataFrame, by: list[str]) -> DataFrame:
    """Variance of the estimates over repetitions."""
    return estimates.groupBy(*by).agg(F.var_samp("estimate").alias("variance"), F.count(F.lit(1)).alias("runs"))


def running_means(draws: DataFrame, by: list[str]) -> DataFrame:
    """For each run, the mean and the extremes of its first draw_no draws."""
    so_far = Window.partitionBy(*by).orderBy("draw_no").rowsBetween(Window.unboundedPreceding, 0)
    return draws.select(*by, "draw_no", (F.sum("y").over(so_far).cast("double") / F.col("draw_no")).alias("avg"), F.max("y").over(so_far).cast("double").alias("max"))


def least_sample(curve: DataFrame, target: float, rule: str = "first", by: list[str] = []) -> DataFrame:  # noqa: B006
    """Least sample size of a curve (draw_no, aer) with aer up to target: "first" reached, or from which it "stays"."""
    if rule == "first":
        return curve.where(F.col("aer") <= target).groupBy(*by).agg(F.min("draw_no").alias("n"))
    missed = curve.groupBy(*by).agg(F.coalesce(F.max(F.when(F.col("aer") > target, F.col("draw_no"))), F.lit(0)).alias("miss"), F.max("draw_no").alias("last"))
    return missed.select(*by, F.when(F.col("miss") < F.col("last"), F.col("miss") + 1).alias("n"))


def factor(baseline_aer: Column, method_aer: Column) -> Column:
    """How many times smaller the method's error is."""
    return F.try_divide(baseline_aer, method_aer)


def tradeoff(plain: DataFrame, tuned: DataFrame, by: list[str], keep: list[str] = []) -> DataFrame:  # noqa: B006
    """Share of direct units saved by the tuned runs and the change of error, from frames (direct, aer) paired by `by`; keep: columns of tuned."""
    a, b = plain.select(*by, F.col("direct").alias("d0"), F.col("aer").alias("e0")), tuned.select(*by, *keep, F.col("direct").alias("d1"), F.col("aer").alias("e1"))
    return a.join(b, by).select(*by, *keep, (1 - F.col("d1") / F.col("d0")).alias("saving"), (F.col("e1") - F.col("e0")).alias("aer_change"))


def quantile_of(source: HiddenSource, value: Column | float) -> DataFrame:
    """Share of records up to a value: the true quantile of an estimate of MAX."""
    v = F.lit(value) if not isinstance(value, Column) else value
    return source.frame().agg(F.avg((F.col("y") <= v).cast("double")).alias("quantile"))


def project_cost(direct: Column, delay_ms: float = 250.0) -> Column:
    return direct * F.lit(float(delay_ms))


def max_initial(limit_ms: float, delay_ms: float = 250.0, avg_neighborhood: float = 0.0) -> int:
    """Initial draws that a time limit pays for if each brings so many further units on average."""
    return int(limit_ms // (delay_ms * (1 + avg_neighborhood)))


def max_subspaces(limit_ms: float, delay_ms: float = 250.0) -> int:
    return int(limit_ms // delay_ms)


def bias_factor(n_rows: Column, n_hits: Column, n: Column, k: Column) -> Column:
    """Chance that a sample of n holds at most k of n_hits hits (hypergeometric), as a sum of products of ratios.

    The first term is a product over draws; each further one follows from its predecessor, so nothing overflows.
    """
    big, m = n_rows.cast("double"), n_hits.cast("double")
    first = F.aggregate(F.sequence(F.lit(0).cast("int"), n.cast("int") - 1), F.lit(1.0), lambda acc, i: acc * F.greatest(F.lit(0.0), big - m - i) / (big - i))
    start = F.struct(first.alias("term"), first.alias("total"))

    def add(state: Column, j: Column) -> Column:
        term = state["term"] * F.greatest(F.lit(0.0), m - j + 1) * F.greatest(F.lit(0.0), n - j + 1) / (j * F.greatest(F.lit(1.0), big - m - n + j))
        return F.struct(term.alias("term"), (state["total"] + term).alias("total"))

    return F.least(F.lit(1.0), F.aggregate(F.sequence(F.lit(1).cast("int"), F.least(k, n).cast("int")), start, add)["total"])
