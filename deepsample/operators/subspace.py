"""The two-phase sub-space sampler.

m of the M sub-spaces are chosen at random and asked once each: the answer tells n_i, the number of records, and shows n1
random ones; if one of them is a hit, n2 more are read. Everything is one lazy plan: the chosen keys are a small semi-join, the
sample a group-limited ranking (each task keeps n1 + n2 rows a sub-space), n_i a partial aggregate.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deepsample.functions.draws import SEED, draw_key
from deepsample.sources.hidden import HiddenSource, is_hit

CHOICE_BINS = 4096


def partition(source: HiddenSource, width: dict[str, int] | int = 1, attrs: list[str] | None = None) -> DataFrame:
    """The source's records with `subspace`: categorical values, and numeric bins grouped by width."""
    keys = []
    for a in source.inputs:
        if attrs is None or a.name in attrs:
            w = width if isinstance(width, int) else width.get(a.name, 1)
            keys.append(F.floor(F.col(a.cell) / w).cast("string") if a.kind == "numeric" and w > 1 else F.col(a.cell).cast("string"))
    return source.frame().withColumn("subspace", F.concat_ws("|", *keys))


def choose(parts: DataFrame, m: int | None = None, fraction: float | None = None, seed: int = SEED, domain: DataFrame | None = None) -> DataFrame:
    """(subspace): m, or a fraction of, the sub-spaces by draw key. Larger fractions contain smaller ones.

    domain (column subspace) declares the space, empty sub-spaces included; by default only those with records count.
    """
    keys = (domain if domain is not None else parts).select("subspace").distinct()
    ordered = keys.withColumn("__u", draw_key(seed, "subspace", "subspace"))
    if m is not None:
        return ordered.orderBy("__u", "subspace").limit(m).select("subspace")
    # Bins of the uniform key tell where the m-th smallest lies; only its bin is sorted.
    binned = ordered.withColumn("__b", F.floor(F.col("__u") * CHOICE_BINS).cast("int"))
    counts = dict(binned.groupBy("__b").count().collect())  # at most CHOICE_BINS rows
    left = math.ceil(sum(counts.values()) * fraction)
    for at in sorted(counts):
        if left <= counts[at]:
            break
        left -= counts[at]
    else:
        return keys
    return binned.where(F.col("__b") < at).select("subspace").unionByName(binned.where(F.col("__b") == at).orderBy("__u", "subspace").limit(left).select("subspace"))


def sample(parts: DataFrame, chosen: DataFrame | None, n1: int, n2: int, eta, seed: int = SEED, side: str = "upper", pages: int | None = None, page_size: int | None = None, by: list[str] = []) -> DataFrame:  # noqa: B006
    """The records read: subspace, rn, key, y, hit, phase. pages limits reading to the first pages of the answer.

    Without chosen, parts holds the records of the chosen sub-spaces only.
    """
    most = n1 + n2
    if pages is not None and page_size:
        most = min(most, pages * page_size)
    on = [*by, "subspace"]
    inside = parts if chosen is None else parts.join(chosen, on, "left_semi")  # a share of all sub-spaces: broadcast only if the planner finds it small
    ranked = inside.withColumn("__u", draw_key(seed, "record", *by, "key")).withColumn("rn", F.row_number().over(Window.partitionBy(*on).orderBy("__u", "key"))).where(F.col("rn") <= most)
    flagged = ranked.withColumn("hit", is_hit(F.col("y"), eta, side))
    second = F.max(F.col("hit") & (F.col("rn") <= n1)).over(Window.partitionBy(*on))
    return flagged.withColumn("__second", second).where((F.col("rn") <= n1) | F.col("__second")).withColumn("phase", F.when(F.col("rn") <= n1, 1).otherwise(2)).drop("__u", "__second")


def sizes(parts: DataFrame, chosen: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """(subspace, n_i) of the chosen sub-spaces, by a partial aggregate; 0 for empty ones."""
    on = [*by, "subspace"]
    counted = parts.join(chosen, on, "left_semi").groupBy(*on).agg(F.count(F.lit(1)).alias("n_i"))
    return chosen.join(counted, on, "left").select(*on, F.coalesce("n_i", F.lit(0)).alias("n_i"))


def groups(sampled: DataFrame, sized: DataFrame, by: list[str] = [], value: Column | None = None) -> DataFrame:  # noqa: B006
    """One row of sums a sub-space: n_i, n, n2, q, s, s0, y1, y2 and the extremes. value replaces y in the sums."""
    on = [*by, "subspace"]
    y = value if value is not None else F.col("y")
    sums = sampled.groupBy(*on).agg(
        F.count(F.lit(1)).alias("n"),
        F.count_if(F.col("phase") == 2).alias("n2"),
        F.count_if("hit").alias("q"),
        F.sum(y).alias("s"),
        F.coalesce(F.sum(F.when(~F.col("hit"), y)), F.lit(0)).alias("s0"),
        F.max(F.when(F.col("rn") == 1, y)).alias("y1"),
        F.max(F.when(F.col("rn") == 2, y)).alias("y2"),
        F.max("y").alias("max_y"),
        F.min("y").alias("min_y"),
    )
    return sized.join(sums, on).where("n_i > 0")


def est_size(sized: DataFrame, n_subspaces: DataFrame) -> DataFrame:
    """Size of the source: the chosen sub-spaces' records scaled by M / m; n_subspaces has one row, column M."""
    return sized.agg(F.sum("n_i").alias("s"), F.count(F.lit(1)).alias("n_chosen")).crossJoin(F.broadcast(n_subspaces)).select((F.col("s") * F.col("M") / F.col("n_chosen")).alias("size"))


def costs(sampled: DataFrame, sized: DataFrame, by: list[str] = [], page_size: int = 50, delay_ms: float = 250.0) -> DataFrame:  # noqa: B006
    """direct = one query for each chosen sub-space (and each further page), associated = the records read."""
    read = sampled.groupBy(*by, "subspace").agg(F.count(F.lit(1)).alias("n"))
    each = sized.join(read, [*by, "subspace"], "left").withColumn("n", F.coalesce("n", F.lit(0))).withColumn("asked", F.greatest(F.lit(1), F.ceil(F.col("n") / page_size)))
    got = each.groupBy(*by).agg(F.sum("asked").alias("direct"), F.sum("n").alias("associated"))
    return got.select(*by, "direct", "associated", (F.col("direct") + F.col("associated")).alias("total_sample"), F.col("direct").alias("queries"), (F.col("direct") * delay_ms).alias("cost_ms"))
