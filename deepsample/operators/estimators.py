"""Estimators: pure aggregations over draws, networks or sub-space sums, optionally one for each value of `by` columns.

All return (.., agg, estimate) rows. Frames of networks have one row a draw: y, hit, net_cnt, net_sum, net_max, net_min.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _named(df: DataFrame, by: list[str], agg: str) -> DataFrame:
    return df.select(*by, F.lit(agg).alias("agg"), F.col("estimate").cast("double").alias("estimate"))


def est_mean(draws: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    return _named(draws.groupBy(*by).agg((F.sum("y") / F.count("y")).alias("estimate")), by, "avg")


def est_max(sample: DataFrame, by: list[str] = [], column: str = "y") -> DataFrame:  # noqa: B006
    return _named(sample.groupBy(*by).agg(F.max(column).alias("estimate")), by, "max")


def est_min(sample: DataFrame, by: list[str] = [], column: str = "y") -> DataFrame:  # noqa: B006
    return _named(sample.groupBy(*by).agg(F.min(column).alias("estimate")), by, "min")


def net_mean() -> Column:
    return F.col("net_sum").cast("double") / F.col("net_cnt")


def est_network_mean(nets: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """Mean of network means: unbiased for a sample of fixed size, biased if it stopped at the k-th hit."""
    return _named(nets.groupBy(*by).agg(F.avg(net_mean()).alias("estimate")), by, "avg")


est_rule2 = est_network_mean


def _rule1_parts() -> list[Column]:
    hit = F.col("hit")
    return [
        F.count_if(hit).alias("l"),
        F.count(F.lit(1)).alias("n"),
        F.avg(F.when(hit, net_mean())).alias("hit_mean"),
        F.avg(F.when(~hit, F.col("y").cast("double"))).alias("ordinary_mean"),
        F.avg(net_mean()).alias("network_mean"),
    ]


def _rule1() -> Column:
    """Share of hits (l-1)/(n-1) times their mean, and the rest times the mean of the n-l ordinary draws. With n = 1 or hits only: the mean of networks."""
    share = (F.col("l") - 1) / (F.col("n") - 1)
    return F.when((F.col("n") == 1) | (F.col("l") == F.col("n")), F.col("network_mean")).otherwise(share * F.coalesce("hit_mean", F.lit(0.0)) + (1 - share) * F.col("ordinary_mean"))


def est_rule1(nets: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    return _named(nets.groupBy(*by).agg(*_rule1_parts()).withColumn("estimate", _rule1()), by, "avg")


def est_combined(nets: DataFrame, k: int | Column, by: list[str] = []) -> DataFrame:  # noqa: B006
    """rule 1 if the k-th hit stopped the draws, else rule 2."""
    parts = nets.groupBy(*by).agg(*_rule1_parts())
    return _named(parts.withColumn("estimate", F.when(F.col("l") == (F.lit(k) if isinstance(k, int) else k), _rule1()).otherwise(F.col("network_mean"))), by, "avg")


def est_poststratified(nets: DataFrame, k: int, by: list[str] = [], stratum_rule: str = "global") -> DataFrame:  # noqa: B006
    """Strata are the draws made under one limit value (eta_level); each stratum is estimated and weighted by its size.

    stratum_rule: "global" takes the run-level case (rule 1 in strata with two hits or more if k hits ended the run),
    "inverse" rule 1 wherever a stratum has two hits, "fixed" the mean of networks everywhere.
    """
    if stratum_rule not in ("global", "inverse", "fixed"):
        raise ValueError(stratum_rule)
    run = nets.groupBy(*by).agg(F.count_if("hit").alias("run_l"), F.count(F.lit(1)).alias("run_n"))
    strata = nets.groupBy(*by, "eta_level").agg(*_rule1_parts())
    joined = strata.join(run, by) if by else strata.crossJoin(F.broadcast(run))  # one row
    inverse = {"global": (F.col("run_l") == k) & (F.col("l") >= 2), "inverse": F.col("l") >= 2, "fixed": F.lit(False)}[stratum_rule]
    weighted = joined.withColumn("w", F.when(inverse, _rule1()).otherwise(F.col("network_mean")) * F.col("n") / F.col("run_n"))
    return _named(weighted.groupBy(*by).agg(F.sum("w").alias("estimate")), by, "avg")


def est_network_ht(nets: DataFrame, n_rows: int, n_draws: int, by: list[str] = [], alpha_digits: int | None = None) -> DataFrame:  # noqa: B006
    """Horvitz-Thompson mean over distinct networks, inclusion probability 1 - C(N-m, n) / C(N, n).

    Columns network and net_cnt; alpha_digits cuts the probabilities to so many digits (published tables do).
    """
    once = nets.dropDuplicates([*by, "network"])
    miss = F.aggregate(F.sequence(F.lit(0), F.lit(n_draws - 1)), F.lit(1.0), lambda acc, i: acc * F.greatest(F.lit(0.0), (F.lit(float(n_rows)) - F.col("net_cnt") - i) / (F.lit(float(n_rows)) - i)))
    alpha = 1 - miss
    if alpha_digits is not None:
        alpha = F.floor(alpha * 10**alpha_digits) / 10.0**alpha_digits
    return _named(once.groupBy(*by).agg((F.sum(F.col("net_sum").cast("double") / alpha) / n_rows).alias("estimate")), by, "avg")


def choose_ratio(b: Column, n: Column, q: Column) -> Column:
    """C(b, q) / C(n, q) for b <= n as a product of q factors; 0 if q > b."""
    i = F.sequence(F.lit(0).cast("int"), F.greatest(q.cast("int") - 1, F.lit(0)))
    product = F.aggregate(i, F.lit(1.0), lambda acc, j: acc * F.greatest(F.lit(0.0), (b - j).cast("double")) / (n - j).cast("double"))
    return F.when(q <= 0, F.lit(1.0)).when((q > b) | (q > n), F.lit(0.0)).otherwise(product)


def est_subspace_total(groups: DataFrame) -> DataFrame:
    """groups with `total`: the closed form of the conditional mean of the two-draw estimator given the sample.

    Columns n_i (records there), n (sampled), n2 (of phase two), q (hits), s (sample sum), s0 (sum of ordinary ones).
    Phase two is entered only after a hit in phase one, so a sample with all q hits in phase two cannot occur (q <= n2
    included); h and g are the chances of it for the whole sample and beside two given ordinary records.
    """
    big, n, n2, q = (F.col(c).cast("double") for c in ("n_i", "n", "n2", "q"))
    s, s0 = F.col("s").cast("double"), F.col("s0").cast("double")
    two_phase = F.col("n2") > 0
    h = F.when(two_phase, choose_ratio(F.col("n2"), F.col("n"), F.col("q"))).otherwise(0.0)
    g = F.when(two_phase, F.when(F.col("q") > F.col("n") - 2, 0.0).otherwise(F.least(F.lit(1.0), choose_ratio(F.col("n2"), F.col("n") - 2, F.col("q"))))).otherwise(0.0)
    base = big * (big - 1) / (n * (n - 1))
    fa, fb = base / (1 - h), base * (1 - g) / (1 - h)
    general = (fa * ((n - 1) * s - (n - q - 1) * s0) + fb * (n - q - 1) * s0) / (big - 1)
    return groups.withColumn("total", F.when(F.col("n") >= F.col("n_i"), s).when(F.col("n") <= 1, big * s).otherwise(general))


def est_expansion(groups: DataFrame) -> DataFrame:
    """groups with `total` = n_i / n times the sample sum: biased, as the sample size depends on the sample."""
    return groups.withColumn("total", F.col("n_i").cast("double") / F.col("n") * F.col("s").cast("double"))


def est_two_draw(groups: DataFrame, p: Column | None = None) -> DataFrame:
    """groups with `total` from the first two draws alone: y1 + y2 (1 - p1) / p2; equal chances 1 / n_i by default."""
    chance = p if p is not None else 1 / F.col("n_i").cast("double")
    return groups.withColumn("total", F.when(F.col("y2").isNull(), F.col("y1").cast("double") * F.col("n_i")).otherwise(F.col("y1").cast("double") + F.col("y2").cast("double") * (1 - chance) / chance))


def est_pairs(sample: DataFrame, groups: DataFrame) -> DataFrame:
    """groups with `total` by the sum over ordered pairs of a sub-space's sample: an oracle of quadratic cost, for tests.

    Every pair weighs by the chance that a sample with such a first two draws satisfies the phase rule.
    """
    a = sample.select("subspace", F.col("rn").alias("ra"), F.col("y").cast("double").alias("ya"), F.col("hit").cast("int").alias("ha"))
    b = sample.select("subspace", F.col("rn").alias("rb"), F.col("y").cast("double").alias("yb"), F.col("hit").cast("int").alias("hb"))
    both = a.join(b, "subspace").where("ra <> rb").join(groups, "subspace")
    n, n2, q, big = F.col("n"), F.col("n2"), F.col("q"), F.col("n_i").cast("double")
    h = F.when(n2 > 0, choose_ratio(n2, n, q)).otherwise(0.0)
    g = F.when(n2 > 0, F.when(q > n - 2, 0.0).otherwise(F.least(F.lit(1.0), choose_ratio(n2, n - 2, q)))).otherwise(0.0)
    # The first two draws are phase one; with a hit among them any arrangement of the rest will do.
    weight = F.when(F.col("ha") + F.col("hb") > 0, F.lit(1.0)).otherwise(1 - g) / ((1 - h) * n * (n - 1))
    summed = both.groupBy("subspace").agg(F.sum(weight * (F.col("ya") + F.col("yb") * (big - 1))).alias("pair_total"))
    return groups.join(summed, "subspace", "left").withColumn("total", F.when(n >= F.col("n_i"), F.col("s").cast("double")).when(n <= 1, big * F.col("s").cast("double")).otherwise(F.col("pair_total"))).drop("pair_total")


def est_subspace_avg(totals: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """Sum of estimated totals over the sum of sizes (a ratio; its bias is of the order of one over the sub-spaces)."""
    return _named(totals.groupBy(*by).agg((F.sum("total") / F.sum("n_i")).alias("estimate")), by, "avg")


def est_sum(avg: DataFrame, size: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """SUM = AVG times size; both are one row (for each value of by)."""
    joined = avg.join(size, by) if by else avg.crossJoin(F.broadcast(size))
    return _named(joined.withColumn("estimate", F.col("estimate") * F.col("size")), by, "sum")


def extreme_quantile(sample: DataFrame, side: str = "max", bound: str = "chebyshev", by: list[str] = []) -> DataFrame:  # noqa: B006
    """The quantile that the sample's extreme reaches at least: 1 - var / (extreme - mean)^2, clamped; null if all are equal.

    bound="cantelli" uses the one-sided inequality, 1 - var / (var + (extreme - mean)^2).
    """
    y = F.col("y").cast("double")
    got = sample.groupBy(*by).agg(F.avg(y).alias("m"), F.var_pop(y).alias("v"), (F.max(y) if side == "max" else F.min(y)).alias("x"))
    gap = F.pow(F.col("x") - F.col("m"), 2)
    tail = F.col("v") / gap if bound == "chebyshev" else F.col("v") / (F.col("v") + gap)
    share = F.when(F.col("x") == F.col("m"), None).otherwise(F.least(F.lit(1.0), F.greatest(F.lit(0.0), 1 - tail)))
    return got.select(*by, F.col("x").alias("extreme"), (share if side == "max" else 1 - share).alias("quantile_bound"))


def combine(estimates: DataFrame, size: str = "size") -> DataFrame:
    """One estimate of several sources of a domain, weighted by their sizes."""
    return estimates.agg((F.sum(F.col("estimate") * F.col(size)) / F.sum(size)).alias("estimate"))


def interval(estimates: DataFrame, level: float = 0.95, by: list[str] = []) -> DataFrame:  # noqa: B006
    """Mean and normal-theory interval from replicate estimates."""
    from statistics import NormalDist

    z = NormalDist().inv_cdf(0.5 + level / 2)
    got = estimates.groupBy(*by).agg(F.avg("estimate").alias("mean"), F.stddev_samp("estimate").alias("sd"), F.count(F.lit(1)).alias("runs"))
    half = z * F.col("sd") / F.sqrt("runs")
    return got.select(*by, "mean", (F.col("mean") - half).alias("low"), (F.col("mean") + half).alias("high"))
