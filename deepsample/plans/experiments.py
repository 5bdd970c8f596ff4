"""The experiment workloads. Repetitions and parameters are columns: a workload is one plan for each population and limit.

Every workload returns (workload, dataset, method, agg, param, run_count, mean_aer, var_estimate, direct, associated, cost_ms), averaged over
runs; comparisons of the three methods add factor, how many times smaller the error is than that of plain sampling.
They compare at equal cost: a budget bounds all direct units of the neighbourhood sampler (draws and collateral), and plain and
sub-space sampling get as many as that sampler spent on average.
Populations are the whole synthetic and natural sets of FIXTURES.md; small=True takes the 1,000-record forms of the paper's size.
"""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deepsample.functions import measures
from deepsample.functions.draws import SEED, draw_key
from deepsample.operators import estimators, neighborhood, subspace
from deepsample.operators.neighborhood import Adaptive, Quantile
from deepsample.sources import fixtures as fx
from deepsample.sources.hidden import HiddenSource, InputAttr

from .lineage import cut

K, FRACTION, N1, N2, DELAY_MS = 8, 0.3, 5, 5, 250.0
EVERY_SKEW = (0, 1, 3, 5, 7, 9)
#: Sample sizes as shares of the records, each a quarter more than the one before.
SIZES = tuple(round(0.0004 * 1.25**i, 6) for i in range(35))


#: Settings of a workload that are prepared at a time: each is a chain of small jobs.
AT_A_TIME = 6


def _together(spark: SparkSession, settings: list[Callable[[], DataFrame]]) -> DataFrame:
    """The union of the settings' results. Their jobs are independent and run side by side."""
    with ThreadPoolExecutor(AT_A_TIME) as pool:
        return fx.union_all(list(pool.map(lambda f: inheritable_thread_target(spark)(f)(), settings)))


def _runs(source: HiddenSource, runs: int) -> DataFrame:
    return source.df.sparkSession.range(runs).withColumnRenamed("id", "run")


def _steady(source: HiddenSource) -> HiddenSource:
    """The same source over a checkpointed population (read again for each setting)."""
    return HiddenSource(cut(source.df), source.inputs, source.measure, source.key, source.page_size, source.record_cap, source.reports_total, source.extra)


def _run_draws(source: HiddenSource, n: int, runs: int, total: int | None = None) -> DataFrame:
    """The first n draws of every run (run, draw_no, key, y). Records that no run can draw are dropped before the ranking.

    The draw keys are uniform, so with this margin a run holds fewer than n of the records kept once in a billion; a count would
    show it, and the ranking would then take all records.
    """
    total = source.frame().count() if total is None else total
    keyed = source.frame().crossJoin(F.broadcast(_runs(source, runs))).withColumn("u", draw_key(SEED, "srs", "run", "key"))
    share = (n + 6 * n**0.5 + 20) / max(1, total)
    kept = cut(keyed.where(F.col("u") < share)) if share < 1 else keyed
    if share < 1 and (kept.groupBy("run").count().where(F.col("count") >= min(n, total)).count() < runs):
        kept = keyed
    return kept.withColumn("draw_no", F.row_number().over(Window.partitionBy("run").orderBy("u", "key"))).where(F.col("draw_no") <= n)


def _srs_sums(source: HiddenSource, n: int, runs: int) -> DataFrame | None:
    """(run, s, m, x): sum, count and maximum of y in the first n draws of every run, or None for the ranking of rows to find them.

    All draws whose key lies well below the n-th are summed where they are read; only those around it, some 12 sqrt(n) a run, are ranked.
    """
    frame = source.frame()
    total = frame.count()
    spread = 6 * n**0.5 + 20
    if n <= spread or n + spread >= total:
        return None
    low, high = (n - spread) / total, (n + spread) / total
    keyed = frame.select("key", "y").crossJoin(F.broadcast(_runs(source, runs))).withColumn("u", draw_key(SEED, "srs", "run", "key")).where(F.col("u") < high)
    at = F.when(F.col("u") >= low, F.struct("u", "key")).alias("at")
    summed = cut(keyed.groupBy("run", at).agg(F.count(F.lit(1)).alias("c"), F.sum("y").alias("s"), F.count("y").alias("m"), F.max("y").alias("x")))
    got = summed.groupBy("run").agg(F.sum(F.when(F.col("at").isNull(), F.col("c"))).alias("sure"), F.sum("c").alias("kept"), F.max(F.when(F.col("at").isNotNull(), F.col("c"))).alias("twice"))
    if got.where((F.coalesce("sure", F.lit(0)) <= n) & (F.col("kept") >= n) & (F.coalesce("twice", F.lit(1)) == 1)).count() < runs:
        return None
    drawn = F.sum("c").over(Window.partitionBy("run").orderBy(F.col("at").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0))
    kept = summed.withColumn("drawn", drawn).where(F.col("drawn") <= n)
    return kept.groupBy("run").agg(F.sum("s").cast(summed.schema["s"].dataType).alias("s"), F.sum("m").alias("m"), F.max("x").alias("x"))


def srs_runs(source: HiddenSource, sizes: list[int], runs: int) -> DataFrame:
    """(run, n, agg, estimate, direct, associated) of plain sampling: one ranking a run serves every size, as smaller samples are prefixes.

    A single size needs no ranking of all its draws.
    """
    sums = cut(summed) if len(sizes) == 1 and (summed := _srs_sums(source, sizes[0], runs)) is not None else None
    if sums is not None:
        base = sums.withColumn("n", F.lit(sizes[0]))
        both = [base.select("run", "n", F.lit(agg).alias("agg"), value.cast("double").alias("estimate")) for agg, value in (("avg", F.col("s") / F.col("m")), ("max", F.col("x")))]
        return fx.union_all(both).withColumns({"direct": F.col("n").cast("double"), "associated": F.lit(0.0)})
    draws = _run_draws(source, max(sizes), runs)
    sized = draws.withColumn("n", F.explode(F.array(*[F.lit(n) for n in sizes]))).where(F.col("draw_no") <= F.col("n"))
    by = ["run", "n"]
    est = estimators.est_mean(sized, by).unionByName(estimators.est_max(sized, by))
    return est.withColumns({"direct": F.col("n").cast("double"), "associated": F.lit(0.0)})


def neighborhood_runs(source: HiddenSource, ks: list[int], n: int | None, eta: float, runs: int, labelled: DataFrame | None = None, draws: DataFrame | None = None) -> DataFrame:
    """(run, k, agg, estimate, direct, associated) at a fixed limit. Networks do not depend on the run and are found once.

    draws, if known, are those up to the largest k-th hit or to a draw not before the n-th.
    """
    labelled = cut(neighborhood.labelled_cells(source, eta)) if labelled is None else labelled
    # No sample reaches beyond its k-th hit, so later draws are not moved, however many n allows.
    draws = neighborhood.initial(source, max(ks), n, eta, by_runs=_runs(source, runs)) if draws is None else draws.where(F.col("draw_no") <= n)
    before = F.coalesce(F.sum(F.col("hit").cast("int")).over(Window.partitionBy("run").orderBy("draw_no").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    tagged = draws.drop("l", "size", "stop_rule").withColumn("before", before).withColumn("k", F.explode(F.array(*[F.lit(k) for k in ks]))).where(F.col("before") < F.col("k"))
    nets = cut(neighborhood.expand(tagged, source, eta, labelled=labelled))
    by = ["run", "k"]
    est = estimators.est_combined(nets, F.col("k"), by).unionByName(estimators.est_max(nets, by, "net_max"))
    spent = neighborhood.costs(nets, source, by)
    return est.join(spent.select(*by, F.col("direct").cast("double").alias("direct"), F.col("associated").cast("double").alias("associated")), by)


def spending(source: HiddenSource, k: int, most: int, eta: float, runs: int, labelled: DataFrame, draws: DataFrame | None = None) -> DataFrame:
    """(draw_no, direct): direct units that the neighbourhood sampler has spent on average after so many draws, k hits at most.

    A draw costs one; the first hit of a network adds its members outside the hit's cell, and a further cell of a network met
    by a later hit was paid for as collateral, not as answer.
    """
    draws = (neighborhood.initial(source, k, most, eta, by_runs=_runs(source, runs)) if draws is None else draws).select("run", "draw_no", "key", "y", "hit", *source.cell_columns)
    nets = neighborhood.expand(draws, source, eta, labelled=labelled)
    in_net, in_cell = Window.partitionBy("run", "network").orderBy("draw_no"), Window.partitionBy("run", "network", *source.cell_columns).orderBy("draw_no")
    first, cell = F.row_number().over(in_net) == 1, F.row_number().over(in_cell) == 1
    added = F.when(~F.col("hit"), 0).otherwise(F.when(first, F.col("net_cnt")).otherwise(0) - F.when(cell, F.col("cell_hits")).otherwise(0))
    so_far = F.sum(1 + F.col("added")).over(Window.partitionBy("run").orderBy("draw_no"))
    curve = cut(nets.withColumn("added", added).withColumn("spent", so_far).select("run", "draw_no", "spent"))
    # A run that ended at its k-th hit has spent the same at any later draw.
    last = curve.groupBy("run").agg(F.max("draw_no").alias("ended"), F.max_by("spent", "draw_no").alias("final"))
    steps = curve.select("draw_no", "spent").unionByName(last.withColumn("draw_no", F.explode(F.expr(f"filter(sequence(ended, {most}), i -> i > ended)"))).select("draw_no", F.col("final").alias("spent")))
    return steps.groupBy("draw_no").agg(F.avg("spent").alias("direct"))


def affordable(source: HiddenSource, k: int, budget: int, eta: float, runs: int, labelled: DataFrame, draws: DataFrame | None = None) -> int:
    """The most initial draws for which the average of all direct units stays within the budget; one at least."""
    within = spending(source, k, budget, eta, runs, labelled, draws).where(F.col("direct") <= budget)
    return within.agg(F.max("draw_no")).first()[0] or 1


def subspace_runs(source: HiddenSource, fractions: list[float], eta: float, runs: int, n1: int = N1, n2: int = N2, width: int | dict = 1, attrs: list[str] | None = None, value: Column | None = None) -> DataFrame:
    """(run, fraction, agg, estimate, direct, associated) of the two-phase sampler; larger fractions extend smaller ones."""
    parts = subspace.partition(source, width, attrs)
    keys = parts.select("subspace").distinct().crossJoin(F.broadcast(_runs(source, runs))).withColumn("u", draw_key(SEED, "subspace", "run", "subspace"))
    ranked = keys.withColumn("r", F.row_number().over(Window.partitionBy("run").orderBy("u", "subspace"))).withColumn("m", F.count(F.lit(1)).over(Window.partitionBy("run")))
    chosen = cut(ranked.where(F.col("r") <= F.ceil(F.col("m") * max(fractions))).select("run", "subspace", "r", "m"))
    by = ["run"]
    # Records meet only the runs that chose their sub-space; counts do not depend on the run.
    counted = parts.groupBy("subspace").agg(F.count(F.lit(1)).alias("n_i"))
    sized = chosen.select("run", "subspace").join(counted, "subspace")
    sampled = subspace.sample(parts.join(chosen.select("run", "subspace"), "subspace"), None, n1, n2, eta, by=by)
    groups = estimators.est_subspace_total(subspace.groups(sampled, sized, by, value)).join(chosen, ["run", "subspace"])
    cut_at = groups.withColumn("fraction", F.explode(F.array(*[F.lit(float(f)) for f in fractions]))).where(F.col("r") <= F.ceil(F.col("m") * F.col("fraction")))
    by = ["run", "fraction"]
    est = estimators.est_subspace_avg(cut_at, by).unionByName(estimators.est_max(cut_at, by, "max_y"))
    return est.join(cut_at.groupBy(*by).agg(F.count(F.lit(1)).cast("double").alias("direct"), F.sum("n").cast("double").alias("associated")), by)


def summary(workload: str, dataset: str, method: str, runs: DataFrame, exact: DataFrame, params: list[str], fixed: dict[str, float] | None = None) -> DataFrame:
    """Average the runs of each parameter setting against the exact answer."""
    judged = measures.with_aer(runs, exact)
    param = F.create_map(*[x for p in params for x in (F.lit(p), F.col(p).cast("double"))], *[F.lit(x) if isinstance(x, str) else F.lit(float(x)) for kv in (fixed or {}).items() for x in kv]) if params or fixed else F.create_map().cast("map<string,double>")
    got = judged.groupBy("agg", *params).agg(F.count(F.lit(1)).alias("run_count"), F.avg("aer").alias("mean_aer"), F.var_samp("estimate").alias("var_estimate"), F.avg("direct").alias("direct"), F.avg("associated").alias("associated"))
    return got.select(F.lit(workload).alias("workload"), F.lit(dataset).alias("dataset"), F.lit(method).alias("method"), "agg", param.alias("param"), "run_count", "mean_aer", "var_estimate", "direct", "associated", measures.project_cost(F.col("direct"), DELAY_MS).alias("cost_ms"))


def population(spark: SparkSession, sf_dir: str, name: str, small: bool = False) -> HiddenSource:
    """Named populations: skew{g} (close input a2), mixed{g} (a2 x a6), sales, docs, priced."""
    if name.startswith("skew"):
        return _steady(fx.skew_source(spark, sf_dir, int(name[4:]), ("a2",), small=small, extra=("sel",)))
    if name.startswith("mixed"):
        return _steady(fx.skew_source(spark, sf_dir, int(name[5:]), ("a2", "a6"), small=small, extra=("sel",)))
    if name.startswith("split"):  # inputs that break the large values into several networks
        return _steady(HiddenSource(fx.skew(spark, sf_dir, int(name[5:]), small=small), (InputAttr("a4"), InputAttr("a6", unit=5))))
    sel = draw_key(SEED, "sel", "key")
    if name == "sales":
        return _steady(HiddenSource(fx.sales(spark, sf_dir).withColumn("sel", sel), fx.numeric("n_orders")))
    if name == "docs":
        return _steady(HiddenSource(fx.docs(spark, sf_dir).withColumn("sel", sel), fx.numeric("n_lines")))
    if name.startswith("docs."):  # another input, or several joined by x
        kinds = {"n_lines": "numeric", "wbin": "numeric", "lang": "categorical", "source": "categorical"}
        return _steady(HiddenSource(fx.docs(spark, sf_dir).withColumn("sel", sel), tuple(InputAttr(a, kinds[a]) for a in name[5:].split("x"))))
    if name == "priced":
        orders = fx.priced(spark, sf_dir).withColumn("sel", sel)
        if small:
            orders = orders.orderBy(draw_key(SEED, "small", "key"), "key").limit(fx.SMALL)
        return _steady(HiddenSource(orders, (InputAttr("year"), InputAttr("priority", "categorical", categories=fx.PRIORITY_LEVELS), InputAttr("status", "categorical"))))
    raise ValueError(name)


def _eta(source: HiddenSource, name: str, etas: dict | None, q: float = 0.95) -> float:
    """The limit given for a population, or else a quantile of it."""
    return etas[name] if etas and name in etas else Quantile(q).value(source)


def _share(source: HiddenSource, share: float) -> int:
    """So many of the source's records, one at least."""
    return max(1, int(source.df.count() * share))


#: Sub-space inputs of each population: one that mixes large and small values.
def _partitioned(spark: SparkSession, sf_dir: str, name: str) -> tuple[HiddenSource, dict]:
    if name.startswith("skew"):
        return population(spark, sf_dir, "mixed" + name[4:]), {"width": 1, "attrs": ["a6"]}
    return population(spark, sf_dir, name), {}


def w03_srs_skew(spark, sf_dir, runs: int = 200, skews=EVERY_SKEW, share: float = 0.05) -> DataFrame:
    """Plain sampling of 5 %: error of AVG and MAX against skew."""

    def one(g):
        s = population(spark, sf_dir, f"skew{g}")
        return summary("w03", f"skew{g}", "srs", srs_runs(s, [_share(s, share)], runs), measures.truth(s), ["n"], {"skew": g})

    return _together(spark, [lambda g=g: one(g) for g in skews])


def w04_least_sample(spark, sf_dir, runs: int = 100, skews=(3, 5, 7, 9), target: float = 0.1) -> DataFrame:
    """Least share of the records that plain sampling needs for an average error of 10 %."""

    def one(g):
        s = population(spark, sf_dir, f"skew{g}")
        total = s.df.count()
        got = srs_runs(s, sorted({max(1, int(total * share)) for share in SIZES}), runs).where("agg = 'avg'")
        curve = measures.with_aer(got, measures.truth(s)).groupBy(F.col("n").alias("draw_no")).agg(F.avg("aer").alias("aer"))
        return measures.least_sample(curve, target, "stays").select(F.lit(g).alias("skew"), F.col("n").alias("n"), (F.col("n") / total).alias("share"))

    return _together(spark, [lambda g=g: one(g) for g in skews])


def w05_k_eta(spark, sf_dir, runs: int = 50, ks=(2, 4, 6, 8, 10, 15, 20, 30), quantiles=(0.80, 0.85, 0.90, 0.95), sets=("skew3", "skew7", "sales"), etas: dict | None = None) -> DataFrame:
    """Neighbourhood sampler without a cost limit: error, direct units and projected cost over k and the limit. etas: by (population, quantile)."""
    populations = {name: population(spark, sf_dir, name) for name in sets}

    def one(name, q):
        s = populations[name]
        return summary("w05", name, "neighbourhood", neighborhood_runs(s, list(ks), None, _eta(s, (name, q), etas, q), runs), measures.truth(s), ["k"], {"quantile": q})

    return _together(spark, [lambda name=name, q=q: one(name, q) for name in sets for q in quantiles])


def w07_skew(spark, sf_dir, runs: int = 100, skews=EVERY_SKEW, etas: dict | None = None) -> DataFrame:
    """Neighbourhood sampler at the default limit against skew."""
    return w05_k_eta(spark, sf_dir, runs, (K,), (0.95,), tuple(f"skew{g}" for g in skews), etas).withColumn("workload", F.lit("w07"))


def w08_bias(spark, sf_dir, runs: int = 50, limits=(200, 500), ks=(2, 4, 6, 8, 10, 15, 20, 30), sets=("sales", "docs"), etas: dict | None = None) -> DataFrame:
    """A limit on direct units: what it buys in initial draws, and how the error moves with k."""

    def one(name, limit):
        s = population(spark, sf_dir, name)
        eta = _eta(s, name, etas)
        cells = neighborhood.labelled_cells(s, eta)
        added = cells.agg(F.sum(F.col("cell_hits") * (F.col("net_cnt") - F.col("cell_hits"))).alias("a")).crossJoin(measures.truth(s)).select((F.col("a") / F.col("cnt")).alias("a")).first()[0] or 0.0
        n = measures.max_initial(limit * DELAY_MS, DELAY_MS, float(added))
        return summary("w08", name, "neighbourhood", neighborhood_runs(s, list(ks), max(n, 1), eta, runs), measures.truth(s), ["k"], {"limit": limit})

    return _together(spark, [lambda name=name, limit=limit: one(name, limit) for name in sets for limit in limits])


def adaptive_runs(source: HiddenSource, k: int, eta: float, policy: Adaptive, runs: int, stratum_rule: str = "global") -> DataFrame:
    """(run, agg, estimate, direct, associated) with a moving limit and post-stratified estimates."""
    draws = neighborhood.initial(source, k, None, eta, by_runs=_runs(source, runs))
    levels = neighborhood.adaptive_levels(source, eta, policy, k)
    nets = cut(neighborhood.expand_adaptive(draws, source, eta, policy, k, levels=levels))
    # Networks of different limits are nested: a cell is charged once, at the lowest limit that reached it.
    reached = nets.where("hit").select("run", F.split_part("network", F.lit("/"), F.lit(2)).alias("network"), F.split_part("network", F.lit("/"), F.lit(1)).cast("int").alias("level")).distinct()
    members = reached.join(levels[1], ["level", "network"]).groupBy("run", *source.cell_columns).agg(F.max("hits").alias("hits")).groupBy("run").agg(F.sum("hits").alias("members"))
    drawn = nets.groupBy("run").agg(F.count_if(~F.col("hit")).alias("ordinary"))
    direct = drawn.join(members, "run", "left").select("run", (F.col("ordinary") + F.coalesce("members", F.lit(0))).cast("double").alias("direct"), F.lit(0.0).alias("associated"))
    est = estimators.est_poststratified(nets, k, ["run"], stratum_rule) if policy.step else estimators.est_combined(nets, k, ["run"])
    return est.unionByName(estimators.est_max(nets, ["run"], "net_max")).join(direct, "run")


def w09_poststrat(spark, sf_dir, runs: int = 30, steps=(0.0, 0.05, 0.1, 0.25, 0.5, 0.75, 1.0), sets=("sales", "skew3", "split3")) -> DataFrame:
    """Post-stratification as the step of the limit grows (step 0: none): saving, the share of direct units saved, and aer_change."""
    populations = {name: population(spark, sf_dir, name) for name in sets}

    def one(name, step):
        s = populations[name]
        eta = Quantile(0.90).value(s)
        return summary("w09", name, "neighbourhood", adaptive_runs(s, K, eta, Adaptive(step=step * eta, lower=2, upper=20), runs), measures.truth(s), [], {"step": step})

    got = cut(_together(spark, [lambda name=name, step=step: one(name, step) for name in sets for step in steps]))
    judged = got.select("dataset", "agg", F.col("param")["step"].alias("step"), "direct", F.col("mean_aer").alias("aer"))
    changes = measures.tradeoff(judged.where("step = 0").drop("step"), judged, ["dataset", "agg"], ["step"])
    return got.withColumn("step", F.col("param")["step"]).join(changes, ["dataset", "agg", "step"]).select(*got.columns, "saving", "aer_change")


def w10_fraction(spark, sf_dir, runs: int = 50, fractions=(0.1, 0.2, 0.3, 0.4, 0.6, 0.8, 1.0), sets=("skew1", "skew3", "sales", "priced"), etas: dict | None = None) -> DataFrame:
    """Sub-space sampler: error and direct units against the share of sub-spaces."""

    def one(name):
        s, how = _partitioned(spark, sf_dir, name)
        return summary("w10", name, "sub-space", subspace_runs(s, list(fractions), _eta(s, name, etas), runs, **how), measures.truth(s), ["fraction"])

    return _together(spark, [lambda name=name: one(name) for name in sets])


def w11_subspace_skew(spark, sf_dir, runs: int = 50, skews=EVERY_SKEW, fraction: float = FRACTION, etas: dict | None = None) -> DataFrame:
    return w10_fraction(spark, sf_dir, runs, (fraction,), tuple(f"skew{g}" for g in skews), etas).withColumn("workload", F.lit("w11"))


def _by_key_range(source: HiddenSource, queries: int) -> tuple[HiddenSource, int]:
    """The source with ranges of its key as sub-spaces, so many that the queries are FRACTION of them, and how many hold records.

    Keys do not tell the measure, so every range mixes large and small values.
    """
    low, high = source.df.agg(F.min(source.key), F.max(source.key)).first()
    width = max(1, int((high - low + 1) * FRACTION / max(1, queries)))
    ranged = HiddenSource(source.df, (InputAttr(source.key, unit=width, origin=low),), source.measure, source.key)
    return ranged, subspace.partition(ranged).select("subspace").distinct().count()


def _compared(source: HiddenSource, workload: str, dataset: str, runs: int, budget: int, fixed: dict, methods=("srs", "neighbourhood", "sub-space"), etas: dict | None = None) -> DataFrame:
    """The methods at equal cost: what the neighbourhood sampler spends of the budget on average, the others spend too."""
    exact, eta = cut(measures.truth(source)), _eta(source, dataset, etas)
    labelled = cut(neighborhood.labelled_cells(source, eta))
    # At most budget draws a run, and seldom more than K hits take; the records meet the runs once for both uses.
    draws = cut(neighborhood.initial(source, K, budget, eta, by_runs=_runs(source, runs)))
    n = affordable(source, K, budget, eta, runs, labelled, draws)
    got = cut(neighborhood_runs(source, [K], n, eta, runs, labelled, draws))
    spent = max(1, int(got.agg(F.avg("direct")).first()[0] + 0.5))
    fixed = {"budget": budget} | fixed
    out = [summary(workload, dataset, "neighbourhood", got, exact, [], fixed)]
    if "srs" in methods:
        out.append(summary(workload, dataset, "srs", srs_runs(source, [spent], runs), exact, [], fixed))
    if "sub-space" in methods:
        ranged, total = _by_key_range(source, spent)
        share = min(1.0, (spent - 0.5) / total) if total else 1.0
        out.append(summary(workload, dataset, "sub-space", subspace_runs(ranged, [share], eta, runs), exact, [], fixed))
    both = cut(fx.union_all(out))
    plain = both.where("method = 'srs'").select("agg", F.col("mean_aer").alias("plain"))  # two rows
    return both.join(F.broadcast(plain), "agg").select(*both.columns, measures.factor(F.col("plain"), F.col("mean_aer")).alias("factor"))


def w12_three_methods(spark, sf_dir, runs: int = 50, skews=EVERY_SKEW, budget: float = 0.05, small: bool = False, etas: dict | None = None) -> DataFrame:
    """The three methods at equal cost against skew."""

    def one(g):
        s = population(spark, sf_dir, f"skew{g}", small)
        return _compared(s, "w12", f"skew{g}", runs, _share(s, budget), {"skew": g}, etas=etas)

    return _together(spark, [lambda g=g: one(g) for g in skews])


def _at_budgets(spark, sf_dir, workload: str, runs: int, shares, sets, etas: dict | None) -> DataFrame:
    populations = {name: population(spark, sf_dir, name) for name in sets}
    return _together(spark, [lambda name=name, p=p: _compared(populations[name], workload, name, runs, _share(populations[name], p), {"share": p}, etas=etas) for name in sets for p in shares])


def w13_size_sweep(spark, sf_dir, runs: int = 50, shares=(0.02, 0.05, 0.1), sets=("sales", "docs", "priced"), etas: dict | None = None) -> DataFrame:
    """The three methods at equal cost against the budget."""
    return _at_budgets(spark, sf_dir, "w13", runs, shares, sets, etas)


def w14_variance(spark, sf_dir, runs: int = 100, sets=("sales", "skew1"), share: float = 0.05, etas: dict | None = None) -> DataFrame:
    """Variance of the estimates of the three methods."""
    return _at_budgets(spark, sf_dir, "w14", runs, (share,), sets, etas)


def w15_proximity(spark, sf_dir, runs: int = 50, inputs=("a1", "a2", "a3", "a4", "a5", "a6"), natural=("n_lines", "wbin", "lang", "source", "langxsource"), share: float = 0.1, g: int = 5, etas: dict | None = None) -> DataFrame:
    """Error against the proximity error of the input used, at a limit on direct units; plain sampling of the same cost beside it."""
    base = cut(fx.skew(spark, sf_dir, g))

    def one(name):
        s = HiddenSource(base, fx.numeric(name.partition(".")[2])) if name.startswith("skew") else population(spark, sf_dir, name)
        return _compared(s, "w15", name, runs, _share(s, share), {"npe": measures.npe(s).first()[0] or 0.0}, ("srs", "neighbourhood"), etas)

    return _together(spark, [lambda name=name: one(name) for name in [f"skew{g}.{a}" for a in inputs] + [f"docs.{a}" for a in natural]])


def w16_equal_aer(spark, sf_dir, runs: int = 50, targets=(0.02, 0.05), sets=("skew1", "priced"), etas: dict | None = None) -> DataFrame:
    """Direct units that sub-space and plain sampling need for the same error of AVG."""

    def one(name):
        p, how = _partitioned(spark, sf_dir, name)
        exact = cut(measures.truth(p))
        fractions = [i / 20 for i in range(1, 21)]
        plain = measures.with_aer(srs_runs(p, list(range(5, 605, 10)), runs).where("agg = 'avg'"), exact).withColumn("method", F.lit("srs"))
        sub = measures.with_aer(subspace_runs(p, fractions, _eta(p, name, etas), runs, **how).where("agg = 'avg'"), exact).withColumn("method", F.lit("sub-space"))
        cols = ["method", "run", "direct", "associated", "aer"]
        curve = cut(plain.select(*cols).unionByName(sub.select(*cols)).groupBy("method", F.col("direct").alias("draw_no")).agg(F.avg("aer").alias("aer"), F.avg(F.col("direct") + F.col("associated")).alias("total")))
        return fx.union_all([_least_total(curve, name, t) for t in targets])

    return _together(spark, [lambda name=name: one(name) for name in sets])


def _least_total(curve: DataFrame, name: str, target: float) -> DataFrame:
    least = measures.least_sample(curve, target, "stays", ["method"]).join(curve, "method").where("n is null or draw_no <= n")
    return least.groupBy("method", "n").agg(F.max("total").alias("total_sample")).select(F.lit(name).alias("dataset"), "method", F.lit(target).alias("target"), F.col("n").alias("direct"), "total_sample")


def w17_selectivity(spark, sf_dir, runs: int = 30, shares=tuple(i / 10 for i in range(1, 11)), sets=("skew5", "sales", "priced"), share: float = 0.05, etas: dict | None = None) -> DataFrame:
    """Queries with a predicate the form answers: error at equal cost, a share of its records, against its selectivity."""
    populations = {name: population(spark, sf_dir, name) for name in sets}

    def one(name, p):
        s = populations[name].where(F.col("sel") < p)
        return _compared(s, "w17", name, runs, _share(s, share), {"selectivity": p}, etas=etas)

    return _together(spark, [lambda name=name, p=p: one(name, p) for name in sets for p in shares])


def w18_control(spark, sf_dir, runs: int = 30, share: float = 0.05, etas: dict | None = None) -> DataFrame:
    """A population whose inputs do not tell the measure: no method should gain much."""
    s = _steady(HiddenSource(fx.events(spark, sf_dir), (InputAttr("event_type", "categorical"), InputAttr("hour"))))
    return _compared(s, "w18", "events", runs, _share(s, share), {}, etas=etas)
