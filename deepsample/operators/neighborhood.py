"""The neighbourhood sampler, and classical cluster sampling as its ancestor.

Draws go on until k hits or n records; then every hit is expanded through its neighbourhood to the hits around it. A
network is a component of cells that hold hits, so it is found on the cell table, which is far smaller than the
records: at a fixed limit the two closures are equal, because hits that share a cell are immediate neighbours.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deepsample.functions.draws import SEED, draw_key, global_rank
from deepsample.plans.lineage import cut
from deepsample.sources.hidden import HiddenSource, is_hit

from . import neighbors

#: Draws that one task numbers; more are ranked in bins.
ONE_TASK_DRAWS = 1_000_000


@dataclass(frozen=True)
class Quantile:
    """A limit taken from the data: over the whole table (prior knowledge), or over a pilot sample of given size."""

    q: float = 0.95
    over: str = "table"
    size: int = 100

    def value(self, source: HiddenSource, side: str = "upper", seed: int = SEED) -> float:
        frame = source.frame()
        if self.over == "pilot":
            frame = frame.orderBy(draw_key(seed, "pilot", "key"), "key").limit(self.size)
        q = self.q if side == "upper" else 1 - self.q
        return float(frame.agg(F.percentile_approx(F.col("y").cast("double"), q, 10_000)).first()[0])


@dataclass(frozen=True)
class Adaptive:
    """After each expansion larger than `upper` added units the limit rises by step, after one smaller than `lower` it falls."""

    step: float
    lower: int = 2
    upper: int = 20
    floor: float | None = None


def limit_value(source: HiddenSource, eta, side: str = "upper") -> float:
    return eta.value(source, side) if isinstance(eta, Quantile) else eta


def initial(source: HiddenSource, k: int | None, n: int | None, eta, seed: int = SEED, side: str = "upper", by_runs: DataFrame | None = None, by: list[str] | None = None) -> DataFrame:
    """The draws until the k-th hit or the n-th record, whichever comes first.

    draw_no, draw_key, key, y, hit, inputs, l (hits), size, stop_rule. The k hits of least draw key tell where to stop, so both
    rules are a top-k or top-n (each task keeps k or n rows) and a filter; no full sort and no loop. The draws are kept
    once, so the source is read once for the hits and once for the draws.
    With by_runs (column run), every run draws on its own, by its own keys; with by, so does every group of records.
    """
    frame = source.frame()
    if by_runs is not None:
        return _initial_runs(frame.crossJoin(F.broadcast(by_runs)), k, n, eta, seed, side, ["run"])
    if by:
        return _initial_runs(frame, k, n, eta, seed, side, by)
    keyed = frame.withColumn("draw_key", draw_key(seed, "srs", "key")).withColumn("hit", is_hit(F.col("y"), eta, side))
    base = keyed if n is None else keyed.orderBy("draw_key", "key").limit(n)
    if k is not None and n is None:
        first = base.where("hit").orderBy("draw_key", "key").limit(k).agg(F.max(F.struct("draw_key", "key")).alias("last"), F.count(F.lit(1)).alias("l")).first()
        if first.l >= k:
            base = base.where((F.col("draw_key") < first.last.draw_key) | (F.col("draw_key") == first.last.draw_key) & (F.col("key") <= first.last.key))
    base = cut(base)
    size = base.count()
    if size <= ONE_TASK_DRAWS:  # the same numbers either way
        numbered = base.withColumn("draw_no", F.row_number().over(Window.orderBy("draw_key", "key")))
    else:
        numbered = global_rank(base, F.col("draw_key"), ["draw_key", "key"], "draw_no").withColumn("draw_no", F.col("draw_no").cast("int"))
    if k is not None and n is not None:
        last = base.where("hit").orderBy("draw_key", "key").limit(k).agg(F.max(F.struct("draw_key", "key")).alias("last"), F.count(F.lit(1)).alias("l_k"))
        numbered = numbered.join(F.broadcast(last)).where((F.col("l_k") < k) | (F.struct("draw_key", "key") <= F.col("last"))).drop("last", "l_k")  # one row
    counts = numbered.agg(F.count_if("hit").alias("l"), F.count(F.lit(1)).alias("size"))
    return _ruled(numbered.crossJoin(F.broadcast(counts)), k)


def _ruled(draws: DataFrame, k: int | None) -> DataFrame:
    return draws.withColumn("stop_rule", F.when(F.col("l") == (k if k is not None else -1), "hits").otherwise("cap"))


def _initial_runs(frame: DataFrame, k: int | None, n: int | None, eta, seed: int, side: str, by: list[str]) -> DataFrame:
    """The draws of every run or group: windows of one partitioning, so one shuffle and sort."""
    keyed = frame.withColumn("draw_key", draw_key(seed, "srs", *by, "key")).withColumn("hit", is_hit(F.col("y"), eta, side))
    order, whole = Window.partitionBy(*by).orderBy("draw_key", "key"), Window.partitionBy(*by)
    if k is not None:  # a run's draws end with its k-th hit, if not before: what comes later is not moved
        first = keyed.where("hit").select(*by, "draw_key", "key").withColumn("__r", F.row_number().over(order)).where(F.col("__r") <= k)
        last = first.groupBy(*by).agg(F.max(F.struct("draw_key", "key")).alias("last"), F.count(F.lit(1)).alias("l_k"))
        # With runs, which are broadcast themselves, one row a run.
        keyed = keyed.join(F.broadcast(last) if by == ["run"] else last, by, "left").where((F.coalesce("l_k", F.lit(0)) < k) | (F.struct("draw_key", "key") <= F.col("last"))).drop("last", "l_k")
    drawn = keyed.withColumn("draw_no", F.row_number().over(order))
    if n is not None:
        drawn = drawn.where(F.col("draw_no") <= n)
        if k is not None:
            before = F.coalesce(F.sum(F.col("hit").cast("int")).over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
            drawn = drawn.withColumn("__before", before).where(F.col("__before") < k).drop("__before")
    return _ruled(drawn.withColumn("l", F.sum(F.col("hit").cast("long")).over(whole)).withColumn("size", F.count(F.lit(1)).over(whole)), k)


def initial_from_walks(source: HiddenSource, accepted: DataFrame, k: int | None, n: int | None, eta, side: str = "upper") -> DataFrame:
    """The same draws taken from accepted drill-down walks, in walk order (a frame of as many rows as walks)."""
    order = Window.orderBy("walk")
    drawn = source.frame().join(F.broadcast(accepted.select("walk", "key")), "key").withColumn("draw_no", F.row_number().over(order)).withColumn("hit", is_hit(F.col("y"), eta, side))
    before = F.coalesce(F.sum(F.col("hit").cast("int")).over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    kept = drawn.withColumn("__before", before).where((F.col("draw_no") <= (n if n is not None else 1 << 30)) & (F.col("__before") < (k if k is not None else 1 << 30))).drop("__before")
    counts = kept.agg(F.count_if("hit").alias("l"), F.count(F.lit(1)).alias("size"))
    return kept.crossJoin(F.broadcast(counts)).withColumn("stop_rule", F.when(F.col("l") == (k if k is not None else -1), "hits").otherwise("cap"))


def labelled_cells(source: HiddenSource, eta, side: str = "upper", radius: int = 1) -> DataFrame:
    """Cells with hits and the sums of the network each belongs to."""
    cells = source.cells([eta], side).where("hits_0 > 0")
    found = neighbors.networks(source, cells, radius)
    sums = found.groupBy("network").agg(F.sum("hits_0").alias("net_cnt"), F.sum("hit_sum_0").alias("net_sum"), F.max("hit_max_0").alias("net_max"), F.min("hit_min_0").alias("net_min"), F.count(F.lit(1)).alias("net_cells"))
    return found.join(sums, "network").select(*source.cell_columns, "network", F.col("hits_0").alias("cell_hits"), "net_cnt", "net_sum", "net_max", "net_min", "net_cells")


def expand(draws: DataFrame, source: HiddenSource, eta, side: str = "upper", radius: int = 1, labelled: DataFrame | None = None) -> DataFrame:
    """draws with their networks (fixed limit). An ordinary draw is a network of one and is never expanded."""
    labelled = labelled if labelled is not None else labelled_cells(source, eta, side, radius)
    joined = draws.join(labelled, source.cell_columns, "left")
    alone = ~F.col("hit") | F.col("net_cnt").isNull()
    own = {"net_cnt": F.lit(1).cast("long"), "net_sum": F.col("y"), "net_max": F.col("y"), "net_min": F.col("y"), "net_cells": F.lit(1).cast("long"), "cell_hits": F.lit(1).cast("long"), "network": F.concat(F.lit("#"), F.col("key").cast("string"))}
    return joined.withColumns({c: F.when(alone, v).otherwise(F.col(c)) for c, v in own.items()}).withColumn("eta_level", F.lit(0))


def examined(nets: DataFrame, source: HiddenSource, labelled: DataFrame, radius: int = 1) -> DataFrame:
    """examined, max, min over all records looked at in the expansion: those of the networks' cells and of the cells beside them.

    Records that were examined but did not join the sample count here; they can still hold an extreme.
    """
    cols = source.cell_columns
    reached = labelled.join(nets.where("hit").select("network").distinct(), "network", "left_semi")
    beside = reached.select(F.explode(neighbors.numeric_keys(source, radius)).alias("k")).select("k.*")
    cells = source.cells()
    for a in source.inputs:
        if a.kind == "categorical":
            on = [a.group, *[c for c in cols if c != a.cell]]
            grouped = reached.select(*cols).join(cells.select(*cols, *source.group_columns), cols).select(*on).distinct()
            beside = beside.unionByName(cells.join(grouped, on, "left_semi").select(*cols))
    return cells.join(beside.distinct(), cols, "left_semi").agg(F.sum("cnt").alias("examined"), F.max("max_y").cast("double").alias("max"), F.min("min_y").cast("double").alias("min"))


def costs(nets: DataFrame, source: HiddenSource, by: list[str] = [], delay_ms: float = 250.0) -> DataFrame:  # noqa: B006
    """direct, associated, total, queries, cost_ms of a run.

    Direct are the draws and the collateral members (hits in other cells than a seed's), each network charged once; the other hits
    of a seed's cell come with its answer and are associated. Queries add one for each neighbour key of a network's cells.
    """
    numeric = sum(a.kind == "numeric" for a in source.inputs)
    seeds = nets.where("hit").groupBy(*by, "network", *source.cell_columns).agg(F.count(F.lit(1)).alias("seeds"), F.first("cell_hits").alias("cell_hits"), F.first("net_cnt").alias("net_cnt"), F.first("net_cells").alias("net_cells"))
    per_net = seeds.groupBy(*by, "network").agg(F.sum("seeds").alias("seeds"), F.sum("cell_hits").alias("seed_cells"), F.first("net_cnt").alias("net_cnt"), F.first("net_cells").alias("net_cells"))
    spent = per_net.groupBy(*by).agg(F.sum(F.col("net_cnt") - F.col("seed_cells")).alias("collateral"), F.sum(F.col("seed_cells") - F.col("seeds")).alias("associated"), F.sum(F.col("net_cells") * 2 * numeric).alias("probed"))
    drawn = nets.groupBy(*by).agg(F.count(F.lit(1)).alias("n_initial"), F.count_if("hit").alias("l_hits"))
    both = drawn.join(spent, by, "left") if by else drawn.join(F.broadcast(spent), F.lit(True), "left")
    filled = both.select(*by, "n_initial", "l_hits", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("collateral", "associated", "probed")])
    direct = F.col("n_initial") + F.col("collateral")
    return filled.select(*by, "n_initial", "l_hits", direct.alias("direct"), "associated", (direct + F.col("associated")).alias("total_sample"), (F.col("n_initial") + F.col("probed")).alias("queries"), (direct * delay_ms).alias("cost_ms"))


def adaptive_levels(source: HiddenSource, eta0: float, policy: Adaptive, k: int, side: str = "upper", radius: int = 1) -> tuple[dict[int, float], DataFrame]:
    """The limits that k expansions can reach, and the cells with hits at each of them, with their networks."""
    sign = 1 if side == "upper" else -1
    reach = range(-k, k + 1) if policy.step else range(1)
    allowed = [j for j in reach if policy.floor is None or sign * (eta0 + sign * j * policy.step) >= sign * policy.floor]
    etas = {j: eta0 + sign * j * policy.step for j in allowed}
    cells = source.cells(list(etas.values()), side)
    levels = F.array(*[F.struct(F.lit(j).alias("level"), *[F.col(f"{n}_{i}").alias(n) for n in ("hits", "hit_sum", "hit_max", "hit_min")]) for i, j in enumerate(etas)])
    active = cells.select(*source.cell_columns, *source.group_columns, F.inline(levels)).where("hits > 0")
    return etas, cut(neighbors.networks(source, cut(active), radius, by=("level",)))


def expand_adaptive(draws: DataFrame, source: HiddenSource, eta0: float, policy: Adaptive, k: int, side: str = "upper", radius: int = 1, hit_status: str = "frozen", levels: tuple[dict[int, float], DataFrame] | None = None) -> DataFrame:
    """draws with networks under a limit that moves after every expansion (eta_level counts the steps).

    Networks of all reachable levels are found at once; a fold over each run's few seeds then walks the levels. Draws
    are judged by the first limit (hit_status "frozen"), or again by the limit in force ("current").
    """
    draws = cut(draws)  # at most the initial sample, and read several times below
    sign = 1 if side == "upper" else -1
    etas, found = levels if levels is not None else adaptive_levels(source, eta0, policy, k, side, radius)
    sums = found.groupBy("level", "network").agg(F.sum("hits").alias("cnt"), F.sum("hit_sum").alias("sum"), F.max("hit_max").alias("max"), F.min("hit_min").alias("min"))
    cols = source.cell_columns
    # A seed reaches the networks of its own cell and of the cells beside it; usually that is one network.
    by = ["run"] if "run" in draws.columns else []
    seeds = draws.where("hit").select(*by, "draw_no", "y", *cols, *source.group_columns)
    near = seeds.select(*by, "draw_no", F.explode(neighbors.numeric_keys(source, radius)).alias("k")).select(*by, "draw_no", "k.*").join(found.select("level", "network", *cols), cols).select(*by, "draw_no", "level", "network")
    for a in source.inputs:
        if a.kind == "categorical":
            on = [a.group, *[c for c in cols if c != a.cell]]
            near = near.unionByName(seeds.join(found.select("level", "network", *on), on).select(*by, "draw_no", "level", "network"))
    reached = near.distinct().join(sums, ["level", "network"]).groupBy(*by, "draw_no", "level").agg(F.sum("cnt").alias("cnt"), F.sum("sum").alias("sum"), F.max("max").alias("max"), F.min("min").alias("min"), F.min("network").alias("network"))
    per_seed = reached.groupBy(*by, "draw_no").agg(F.map_from_entries(F.collect_list(F.struct("level", F.struct("cnt", "sum", "max", "min", "network")))).alias("nets"))  # at most 2k+1 levels
    trail = seeds.join(per_seed, [*by, "draw_no"], "left").groupBy(*by).agg(F.array_sort(F.collect_list(F.struct("draw_no", "y", "nets")), lambda a, b: a["draw_no"] - b["draw_no"]).alias("seeds"))  # at most k seeds a run
    low, high = min(etas), max(etas)
    eta_of = lambda level: F.lit(float(eta0)) + sign * level * F.lit(float(policy.step))

    def fold(state: Column, seed: Column) -> Column:
        level = state["level"]
        net = F.when(seed["nets"].isNotNull(), F.element_at(seed["nets"], level))
        counted = is_hit_at(seed["y"].cast("double"), eta_of(level), side)
        cnt = F.coalesce(net["cnt"], F.lit(0)) + F.when(counted, 0).otherwise(1)
        size = cnt - 1  # added units, not the seed
        moved = F.when(size > policy.upper, F.least(level + 1, F.lit(high))).when(size < policy.lower, F.greatest(level - 1, F.lit(low))).otherwise(level)
        own = F.when(counted, F.lit(None).cast("decimal(18,4)")).otherwise(seed["y"])
        row = F.struct(
            seed["draw_no"].alias("draw_no"), level.alias("eta_level"), cnt.cast("long").alias("net_cnt"),
            (F.coalesce(net["sum"].cast("double"), F.lit(0.0)) + F.coalesce(own.cast("double"), F.lit(0.0))).alias("net_sum"),
            F.greatest(net["max"], own).cast("double").alias("net_max"), F.least(net["min"], own).cast("double").alias("net_min"), F.concat(level.cast("string"), F.lit("/"), F.coalesce(net["network"], F.concat(F.lit("#"), seed["draw_no"].cast("string")))).alias("network"),
        )
        return F.struct(moved.cast("int").alias("level"), F.concat(state["rows"], F.array(row)).alias("rows"))

    row_type = "array<struct<draw_no:int,eta_level:int,net_cnt:bigint,net_sum:double,net_max:double,net_min:double,network:string>>"
    start = F.struct(F.lit(0).cast("int").alias("level"), F.array().cast(row_type).alias("rows"))
    folded = trail.select(*by, F.inline(F.aggregate("seeds", start, fold)["rows"]))
    joined = draws.join(folded, [*by, "draw_no"], "left")
    # A draw's level is that in force at its turn: the level of the next seed, or what the last seed left.
    after = trail.select(*by, F.aggregate("seeds", start, fold)["level"].alias("last_level"))
    joined = joined.join(after, by, "left") if by else joined.join(F.broadcast(after), F.lit(True), "left")
    ahead = Window.partitionBy(*by).orderBy("draw_no").rowsBetween(0, Window.unboundedFollowing)
    in_force = F.coalesce(F.first("eta_level", ignorenulls=True).over(ahead), "last_level", F.lit(0))
    levelled = joined.withColumn("eta_level", in_force.cast("int")).drop("last_level")
    own_y = F.col("y").cast("double")
    out = levelled.withColumns({"net_cnt": F.coalesce("net_cnt", F.lit(1).cast("long")), "net_sum": F.coalesce("net_sum", own_y), "net_max": F.coalesce("net_max", own_y), "net_min": F.coalesce("net_min", own_y), "network": F.coalesce("network", F.concat(F.lit("#"), F.col("key").cast("string")))})
    if hit_status == "current":
        out = out.withColumn("hit", is_hit_at(own_y, eta_of(F.col("eta_level")), side))
    elif hit_status != "frozen":
        raise ValueError(hit_status)
    return out


def is_hit_at(y: Column, eta: Column, side: str) -> Column:
    return y > eta if side == "upper" else y < eta


def cluster_sample(source: HiddenSource, n: int, eta, seed: int = SEED, side: str = "upper") -> DataFrame:
    """Classical adaptive cluster sampling: n draws, a fixed limit, every hit expanded."""
    return expand(initial(source, None, n, eta, seed, side), source, eta, side)
