"""Drill-down walks: the baseline's way to a random record through a form that overflows.

A walk binds one input after another to a random value of its domain until the answer fits a page, dies on an empty answer,
and else picks a record of the answer. All walks run at once: values are hashes of (seed, walk, input), and the
stop level is read off one table of counts, keyed by the set of bound inputs and their values, by one equi-join a level.
Records are numbered once inside the answers where walks end, and a walk's pick is an equi-join with those numbers.
"""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deepsample.functions.draws import SEED, draw_key, global_rank
from deepsample.plans.lineage import cut
from deepsample.sources.hidden import HiddenSource


def domains(source: HiddenSource) -> dict[str, DataFrame]:
    """For each input its active values, numbered from 0: a table of the form's choices."""
    frame = source.frame()
    return {c: global_rank(frame.select(c).distinct(), F.col(c), [c], "__rank").withColumn("pos", (F.col("__rank") - 1).cast("int")).drop("__rank") for c in source.cell_columns}


def walks(source: HiddenSource, n_walks: int, seed: int = SEED, order: str = "fixed", page_size: int | None = None) -> DataFrame:
    """One row a walk: walk, stop_level, cnt, domain_product, queries, fate (stop, overflow, dead), key, y.

    order="random" permutes the inputs for each walk.
    """
    spark, cols = source.df.sparkSession, source.cell_columns
    page = page_size or source.page_size or 1
    now = spark.range(n_walks).select(F.col("id").alias("walk"))
    for c, d in domains(source).items():
        d = cut(d)
        now = now.withColumn(f"d_{c}", F.lit(d.count()))
        now = now.withColumn("pos", F.floor(draw_key(seed, f"walk-{c}", "walk") * F.col(f"d_{c}")).cast("int")).join(d.select("pos", F.col(c).alias(f"v_{c}")), "pos").drop("pos")
    # The inputs bound after so many steps, as bits.
    orders = list(permutations(range(len(cols)))) if order == "random" else [tuple(range(len(cols)))]
    masks = [[sum(1 << i for i in p[:level]) for p in orders] for level in range(1, len(cols) + 1)]
    which = F.floor(draw_key(seed, "walk-order", "walk") * len(orders)).cast("int") if order == "random" else F.lit(0)
    table = source.prefix_counts("any" if order == "random" else "fixed", mask=True)
    counts = cut(table.select(F.col("mask").alias("__mask"), *[F.col(c).alias(f"__{c}") for c in cols], "cnt"))
    now = now.withColumn("__o", which)
    for level in range(1, len(cols) + 1):
        now = now.withColumn(f"m{level}", F.get(F.array(*[F.lit(m) for m in masks[level - 1]]), F.col("__o")))
        met = [F.col("__mask") == F.col(f"m{level}"), *[F.col(f"__{c}").eqNullSafe(F.when(_bound(F.col(f"m{level}"), i), F.col(f"v_{c}"))) for i, c in enumerate(cols)]]
        now = now.join(counts, met, "left").withColumn(f"c{level}", F.coalesce("cnt", F.lit(0))).drop("cnt", "__mask", *[f"__{c}" for c in cols])
    stop, cnt, mask = F.lit(len(cols)), F.col(f"c{len(cols)}"), F.col(f"m{len(cols)}")
    for level in range(len(cols) - 1, 0, -1):
        fits = F.col(f"c{level}") <= page
        stop, cnt, mask = F.when(fits, level).otherwise(stop), F.when(fits, F.col(f"c{level}")).otherwise(cnt), F.when(fits, F.col(f"m{level}")).otherwise(mask)
    product = F.lit(1.0)
    for i, c in enumerate(cols):
        product = product * F.when(_bound(F.col("mask"), i), F.col(f"d_{c}")).otherwise(1)
    fate = F.when(F.col("cnt") == 0, "dead").when(F.col("cnt") > page, "overflow").otherwise("stop")
    ended = now.select("walk", *[f"v_{c}" for c in cols], *[f"d_{c}" for c in cols], stop.cast("int").alias("stop_level"), cnt.cast("long").alias("cnt"), mask.alias("mask"))
    ended = cut(ended.select("walk", "mask", *[f"v_{c}" for c in cols], "stop_level", "cnt", product.alias("domain_product"), F.col("stop_level").cast("long").alias("queries"), fate.alias("fate")))
    picks = ended.where("cnt > 0").withColumn("pick", F.floor(draw_key(seed, "walk-pick", "walk") * F.col("cnt")) + 1)
    found = None
    for m in sorted({m for by_level in masks for m in by_level}):
        bound = [c for i, c in enumerate(cols) if m >> i & 1]
        here = picks.where(F.col("mask") == m).select("walk", "pick", *[F.col(f"v_{c}").alias(c) for c in bound])
        # Only answers where walks end are numbered, each once, however many walks end there.
        answers = source.frame().join(here.select(*bound).distinct(), bound, "left_semi")
        numbered = answers.withColumn("pick", F.row_number().over(Window.partitionBy(*bound).orderBy("key")).cast("long"))
        part = here.join(numbered, [*bound, "pick"]).select("walk", "key", "y")
        found = part if found is None else found.unionByName(part)
    return ended.drop("mask", *[f"v_{c}" for c in cols]).join(found, "walk", "left")


def _bound(mask: Column, i: int) -> Column:
    return mask.bitwiseAND(F.lit(1 << i)) != 0


def reject(walked: DataFrame, rejection: str = "exact", scale: float | None = None, seed: int = SEED) -> DataFrame:
    """Accepted walks, so that all reachable records are equally likely; `accept` is the chance used.

    exact: (domain product x count) over its maximum. scaled: over a given constant, cut at 1 (faster, not quite uniform). none: all
    walks with a record, with their weight for reweighting.
    """
    alive = walked.where("cnt > 0").withColumn("weight", F.col("domain_product") * F.col("cnt"))
    if rejection == "none":
        return alive.withColumn("accept", F.lit(1.0))
    if rejection == "scaled":
        kept = alive.withColumn("accept", F.least(F.lit(1.0), F.col("weight") / F.lit(float(scale))))
    elif rejection == "exact":
        kept = alive.crossJoin(F.broadcast(alive.agg(F.max("weight").alias("top")))).withColumn("accept", F.col("weight") / F.col("top")).drop("top")
    else:
        raise ValueError(rejection)
    return kept.where(draw_key(seed, "walk-accept", "walk") < F.col("accept"))


def est_size(walked: DataFrame) -> DataFrame:
    """Size of the source: mean over walks of domain product times count, dead walks counting 0."""
    return walked.agg(F.avg(F.col("domain_product") * F.col("cnt")).alias("size"))
