"""Worked examples, exact enumerations and sequential brute force."""

import itertools
import math
from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from deepsample.functions import measures
from deepsample.functions.draws import draw_key, global_rank, srs
from deepsample.operators import drilldown, estimators, graph, neighborhood, neighbors, subspace
from deepsample.queries import QUERIES
from deepsample.operators.neighborhood import Quantile
from deepsample.queries.samplers import ADAPTIVE, DEAR, ETA, K, SAMPLES
from deepsample.sources import fixtures as fx
from deepsample.sources.hidden import Budget, HiddenSource, InputAttr


def test_worked_example(spark, sf):
    """Recomputed by hand from the ten steps of the orders' prices; the last two are one network."""
    y = {}
    for r in fx.priced(spark, sf).collect():
        step = min(10, 1 + int(r.y // 4500))
        y[step] = max(y.get(step, 0.0), float(r.y))
    assert sorted(y) == list(range(1, 11)) and [i for i in y if y[i] > DEAR] in ([9, 10], [10, 9])
    alone, both = 1 - 9 / 10 * 8 / 9, 1 - 8 / 10 * 7 / 9
    got = {r["sample"]: r for r in QUERIES["worked_example"](spark, sf).collect()}
    for name, (a, b) in SAMPLES.items():
        nets = {(y[9] + y[10], 2) if i >= 9 else (y[i], 1) for i in (a, b)}
        assert got[name]["srs"] == pytest.approx((y[a] + y[b]) / 2, abs=1e-5)
        assert got[name]["ht"] == pytest.approx(sum(t / (both if m == 2 else alone) for t, m in nets) / 10, abs=1e-5)
        assert got[name]["ht_two_digits"] == pytest.approx(sum(t / ((int(100 * both) if m == 2 else int(100 * alone + 1e-9)) / 100) for t, m in nets) / 10, rel=0.06)
        assert got[name]["network_mean"] == pytest.approx(sum((y[9] + y[10]) / 2 if i >= 9 else y[i] for i in (a, b)) / 2, abs=1e-5)


def test_queries_that_made_up_their_rows_read_orders(spark, sf):
    for name in ("worked_example", "bias_factor"):
        assert any("orders.parquet" in f for f in QUERIES[name](spark, sf).inputFiles())


def test_neighborhood_example(spark):
    """One input: 2 is its own immediate cell, 1 and 3 are collateral."""
    s = HiddenSource(spark.createDataFrame([(1, 1.0, 1), (2, 1.0, 2), (3, 1.0, 3), (4, 1.0, 5), (5, 1.0, None)], "key long, y double, a long"), (InputAttr("a"),))
    got = {(r.neighbor, r.kind) for r in neighbors.pairs(s, s.cells()).where("cell = '2'").collect()}
    assert got == {("2", "immediate"), ("1", "collateral"), ("3", "collateral")}
    assert neighbors.pairs(s, s.cells()).where("cell like '-%'").count() == 1  # a missing input is near itself only


def _closed_form(big, n1, n2, ys, eta):
    """The estimate for each ordering's sample, in fractions."""
    seen = ys[:n1]
    if any(y > eta for y in seen):
        seen = ys[: n1 + n2]
    n, m2 = len(seen), len(seen) - n1 if len(seen) > n1 else 0
    if n >= big:
        return Fraction(sum(seen))
    q, s, s0 = sum(y > eta for y in seen), Fraction(sum(seen)), Fraction(sum(y for y in seen if y <= eta))
    c = lambda a, b: math.comb(a, b) if 0 <= b <= a else 0
    h = Fraction(c(m2, q), c(n, q)) if m2 and q <= m2 else Fraction(0)
    g = Fraction(c(m2, q), c(n - 2, q)) if m2 and q <= m2 and q <= n - 2 else Fraction(0)
    base = Fraction(big * (big - 1), n * (n - 1))
    return (base / (1 - h) * ((n - 1) * s - (n - q - 1) * s0) + base * (1 - g) / (1 - h) * (n - q - 1) * s0) / (big - 1)


@pytest.mark.parametrize("ys,n1,n2", [((1, 2, 3, 50, 70), 2, 2), ((1, 1, 4, 60, 61, 62), 2, 2), ((1, 2, 90, 91, 5, 6), 3, 2), ((7, 7, 7, 7), 2, 1)])
def test_two_phase_total_is_unbiased_over_every_ordering(spark, ys, n1, n2):
    orders = list(itertools.permutations(ys))
    assert sum(_closed_form(len(ys), n1, n2, o, 40) for o in orders) / len(orders) == sum(ys)
    # The DataFrame form gives the same number for every ordering.
    rows = [(str(i), rn + 1, float(y)) for i, o in enumerate(orders) for rn, y in enumerate(o)]
    df = spark.createDataFrame(rows, "subspace string, rn int, y double").withColumn("hit", F.col("y") > 40)
    first = df.where(F.col("rn") <= n1).groupBy("subspace").agg(F.max("hit").alias("second"))
    sample = df.join(first, "subspace").where((F.col("rn") <= n1) | (F.col("second") & (F.col("rn") <= n1 + n2))).withColumn("phase", F.when(F.col("rn") <= n1, 1).otherwise(2))
    sized = df.groupBy("subspace").agg(F.count(F.lit(1)).alias("n_i"))
    groups = subspace.groups(sample, sized)
    closed = {r.subspace: r.total for r in estimators.est_subspace_total(groups).collect()}
    paired = {r.subspace: r.total for r in estimators.est_pairs(sample, groups).collect()}
    for i, o in enumerate(orders):
        exact = float(_closed_form(len(ys), n1, n2, o, 40))
        assert closed[str(i)] == pytest.approx(exact) and paired[str(i)] == pytest.approx(exact)


def test_rule_one_divides_by_the_ordinary_draws(spark):
    """Mean of a population of 14.6: the estimator with n - l is nearly unbiased, the naive mean is not."""
    ys = [1.0] * 40 + [2.0] * 40 + [5.0] * 10 + [60.0, 80.0, 100.0, 120.0, 140.0, 160.0, 170.0, 180.0, 190.0, 200.0]
    truth = sum(ys) / len(ys)
    s = HiddenSource(spark.createDataFrame([(i, y, i) for i, y in enumerate(ys)], "key long, y double, a long"), (InputAttr("a", unit=1000),))
    draws = neighborhood.initial(s, 4, None, 50.0, by_runs=spark.range(600).withColumnRenamed("id", "run"))
    nets = draws.withColumns({"net_sum": F.col("y"), "net_cnt": F.lit(1)})
    got = estimators.est_rule1(nets, ["run"]).agg(F.avg("estimate"), F.stddev("estimate")).first()
    naive = estimators.est_network_mean(nets, ["run"]).agg(F.avg("estimate")).first()[0]
    assert abs(got[0] - truth) < 4 * got[1] / 600**0.5
    assert abs(naive - truth) > abs(got[0] - truth)


def test_networks_equal_record_level_search(spark, sf):
    s = HiddenSource(fx.skew(spark, sf, 5, small=True), (InputAttr("a3"), InputAttr("a5")))
    eta = 400.0
    got = {(r.in_a3, r.in_a5): (r.network, r.net_cnt) for r in neighborhood.labelled_cells(s, eta).collect()}
    hits = [(r.in_a3, r.in_a5) for r in s.frame().where(F.col("y") > eta).collect()]
    cells = set(hits)
    seen, groups = set(), []
    for start in sorted(cells):
        if start in seen:
            continue
        todo, group = [start], set()
        while todo:
            a, b = todo.pop()
            if (a, b) in group:
                continue
            group.add((a, b))
            todo += [c for c in ((a + 1, b), (a - 1, b), (a, b + 1), (a, b - 1)) if c in cells]
        seen |= group
        groups.append(group)
    assert len({v[0] for v in got.values()}) == len(groups)
    for group in groups:
        assert len({got[c][0] for c in group}) == 1
        assert {got[c][1] for c in group} == {sum(h in group for h in hits)}


def test_components_on_files_equal_components_in_one_task(spark):
    import random

    rng = random.Random(3)
    rows = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(400, 460)]
    df = spark.createDataFrame(rows, "a long, b long")
    one = {r.node: r.root for r in graph.components(df).collect()}
    many = {r.node: r.root for r in graph.components(df, one_task_links=0).collect()}
    assert one == many and one[460] == 400


def test_closure_reaches_what_components_hold_and_stops_on_cycles(spark):
    df = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (5, 6)], "a long, b long")
    got, cut_short = graph.closure(spark.createDataFrame([(1, 1), (2, 6)], "seed_no int, node long"), df)
    assert {(r.seed_no, r.node) for r in got.collect()} == {(1, 1), (1, 2), (1, 3), (2, 5), (2, 6)} and not cut_short
    assert graph.closure(spark.createDataFrame([(1, 1)], "seed_no int, node long"), df, max_rounds=1)[1]


def _sequential(records, draws, eta0, policy, k):
    """One seed after another on records: (draw_no -> (level, count, sum)), and every draw's level."""
    by_cell = {}
    for y, a in records:
        by_cell.setdefault(a, []).append(y)
    level, nets, levels, waiting = 0, {}, {}, []
    for d in draws:
        waiting.append(d.draw_no)
        if not d.hit:
            continue
        eta = eta0 + level * policy.step
        todo, seen = [d.in_a2 - 1, d.in_a2, d.in_a2 + 1], set()
        while todo:
            a = todo.pop()
            if a in seen or not any(y > eta for y in by_cell.get(a, [])):
                continue
            seen.add(a)
            todo += [a - 1, a + 1]
        members = [y for a in seen for y in by_cell[a] if y > eta] + ([] if d.y > eta else [d.y])
        nets[d.draw_no] = (level, len(members), float(sum(members)))
        for w in waiting:
            levels[w] = level
        waiting = []
        if len(members) - 1 > policy.upper:
            level = min(level + 1, k)
        elif len(members) - 1 < policy.lower:
            level = max(level - 1, -k)
    for w in waiting:
        levels[w] = level
    return nets, levels


def test_moving_limit_equals_sequential_search(spark, sf):
    s = fx.skew_source(spark, sf, 3, ("a2",))
    draws = neighborhood.initial(s, K, None, ETA["skew3"]).orderBy("draw_no").collect()
    records = [(r.y, r.in_a2) for r in s.frame().select("y", "in_a2").collect()]
    nets, levels = _sequential(records, draws, ETA["skew3"], ADAPTIVE, K)
    got = {r.draw_no: r for r in QUERIES["neighborhood_adaptive"](spark, sf).collect()}
    assert {d: got[d].eta_level for d in got} == levels
    for d, (level, cnt, total) in nets.items():
        assert (got[d].eta_level, got[d].net_cnt) == (level, cnt) and got[d].net_sum == pytest.approx(total)
    post = {r.stratum_rule: r.estimate for r in QUERIES["neighborhood_poststratified"](spark, sf).collect()}
    total = 0.0
    for h in set(levels.values()):
        mine = [d for d in draws if levels[d.draw_no] == h]
        total += sum(nets[d.draw_no][2] / nets[d.draw_no][1] if d.hit else float(d.y) for d in mine)
    assert post["fixed"] == pytest.approx(total / len(draws), abs=1e-4)


def test_walks_reach_records_uniformly_after_rejection(spark):
    """Exhaustive chance of each record: accepted walks favour none."""
    rows = [(i, 1.0, a, b) for i, (a, b) in enumerate([(0, 0), (0, 0), (0, 1), (1, 0), (2, 1), (2, 1), (2, 0)])]
    s = HiddenSource(spark.createDataFrame(rows, "key long, y double, a long, b long"), (InputAttr("a"), InputAttr("b")), page_size=2)
    walked = drilldown.walks(s, 20_000)
    counts = {r.key: r["count"] for r in drilldown.reject(walked).groupBy("key").count().collect()}
    mean = sum(counts.values()) / 7
    assert set(counts) == set(range(7)) and all(abs(c - mean) < 6 * mean**0.5 for c in counts.values())
    assert drilldown.est_size(walked).first()[0] == pytest.approx(7, rel=0.05)
    assert drilldown.reject(drilldown.walks(s, 20_000, order="random")).select("key").distinct().count() == 7


def test_draws_from_walks_keep_the_stop_rule(spark, sf):
    s = HiddenSource(fx.events(spark, sf), (InputAttr("event_type", "categorical"), InputAttr("hour")), page_size=10)
    accepted = drilldown.reject(drilldown.walks(s, 3000))
    order = [r.key for r in accepted.orderBy("walk").collect()]
    values = {r.key: float(r.y) for r in s.frame().collect()}
    for k, n in ((2, None), (None, 5), (2, 5)):
        want, hits = [], 0
        for key in order:
            if (n and len(want) == n) or (k and hits == k):
                break
            want.append(key)
            hits += values[key] > 60
        got = neighborhood.initial_from_walks(s, accepted, k, n, 60.0).orderBy("draw_no").collect()
        assert [r.key for r in got] == want and (not got or got[0].l == hits)
    assert QUERIES["neighborhood_from_walks"](spark, sf).count() == 1


def test_budget_and_caps(spark, sf):
    assert Budget(limit_ms=1000, price_ms=250).queries() == 4
    probes = spark.range(10).withColumnRenamed("id", "probe_id")
    assert Budget(max_queries=3).cut(probes, "probe_id").count() == 3
    s = HiddenSource(fx.priced(spark, sf), (InputAttr("year"),), record_cap=4)
    got = s.probe(s.frame().select("in_year").distinct().withColumn("probe_id", F.col("in_year")))
    assert got.groupBy("probe_id").count().agg(F.max("count")).first()[0] == 4
    assert measures.max_initial(10_000, 250, 1.0) == 20 and measures.max_subspaces(10_000) == 40


def test_ranks_and_draws(spark):
    df = spark.createDataFrame([(i, float((i * 37) % 11)) for i in range(200)], "key long, v double")
    want = {k: n + 1 for n, (_, k) in enumerate(sorted((float((i * 37) % 11), i) for i in range(200)))}
    assert {r.key: r.pos for r in global_rank(df, F.col("v"), ["key"], "pos", 7).collect()} == want
    a = [r.key for r in srs(df, 20).orderBy("draw_no").collect()]
    assert a == [r.key for r in srs(df.repartition(7), 50).orderBy("draw_no").collect()][:20]
    assert a == [r.key for r in srs(df, 20, oversample=5, rows=200).orderBy("draw_no").collect()]
    assert 0 <= df.select(F.min(draw_key(1, "t", "key", algo="xxhash64"))).first()[0] < 1


def test_bias_factor_is_the_hypergeometric_sum(spark):
    for big, m, n, k in [(30, 6, 10, 2), (30, 6, 10, 6), (12, 12, 3, 1), (20, 0, 5, 2)]:
        want = sum(math.comb(m, j) * math.comb(big - m, n - j) for j in range(k + 1) if n - j >= 0) / math.comb(big, n)
        got = spark.range(1).select(measures.bias_factor(F.lit(big), F.lit(m), F.lit(n), F.lit(k))).first()[0]
        assert got == pytest.approx(want)


def test_sums_of_runs_equal_the_ranked_draws(spark):
    from deepsample.plans import experiments as x

    df = spark.range(3000).select(F.col("id").alias("key"), F.when(F.col("id") % 97 > 0, F.col("id") % 251).cast("decimal(18,4)").alias("y"), (F.col("id") % 20).alias("a"))
    s = HiddenSource(df, (InputAttr("a"),))
    for n in (500, 1500):
        want = {r.run: (r.s, r.m, r.x) for r in x._run_draws(s, n, 7).groupBy("run").agg(F.sum("y").alias("s"), F.count("y").alias("m"), F.max("y").alias("x")).collect()}
        assert {r.run: (r.s, r.m, r.x) for r in x._srs_sums(s, n, 7).collect()} == want
        assert x.srs_runs(s, [n], 7).schema == x.srs_runs(s, [n, 5], 7).schema
    assert x._srs_sums(s, 20, 7) is None and x._srs_sums(s, 2990, 7) is None


def test_runs_move_no_draw_after_their_last_hit(spark):
    df = spark.range(2000).select(F.col("id").alias("key"), (F.col("id") % 10).cast("decimal(18,4)").alias("y"), (F.col("id") % 10).alias("a"))
    runs = spark.range(3).withColumnRenamed("id", "run")
    s = HiddenSource(df, (InputAttr("a"),))
    for n in (10, 1500):
        drawn = neighborhood.initial(s, 4, n, 8.5, by_runs=runs)
        plan = drawn._jdf.queryExecution().optimizedPlan().toString()
        assert "l_k" in plan  # the rows are cut at the last hit before they are numbered
        got = [(r.run, r.draw_no, r.key) for r in drawn.orderBy("run", "draw_no").collect()]
        want = []
        for run, rows in itertools.groupby(df.crossJoin(runs).withColumn("u", draw_key(42, "srs", "run", "key")).orderBy("run", "u", "key").collect(), lambda r: r.run):
            hits = 0
            for number, r in enumerate(rows, 1):
                if hits == 4 or number > n:
                    break
                want.append((run, number, r.key))
                hits += r.y > 8.5
        assert got == want


def test_edge_populations(spark):
    empty = HiddenSource(spark.createDataFrame([], "key long, y double, a long"), (InputAttr("a"),))
    one = HiddenSource(spark.createDataFrame([(1, 5.0, 1)], "key long, y double, a long"), (InputAttr("a"),))
    same = HiddenSource(spark.createDataFrame([(i, 2.0, i % 3) for i in range(9)] + [(99, None, 1)], "key long, y double, a long"), (InputAttr("a"),))
    for s, want in ((empty, None), (one, 5.0), (same, 2.0)):
        parts = subspace.partition(s)
        chosen = subspace.choose(parts, fraction=1.0)
        sampled = subspace.sample(parts, chosen, 2, 2, 1.0)
        total = estimators.est_subspace_total(subspace.groups(sampled, subspace.sizes(parts, chosen)))
        got = estimators.est_subspace_avg(total).first().estimate
        assert got == (pytest.approx(want) if want else None)
        for k, n in ((3, None), (None, 4), (3, 4), (1, 1)):
            nets = neighborhood.expand(neighborhood.initial(s, k, n, 1.0), s, 1.0)
            est = estimators.est_combined(nets, k or 0).first()
            assert (est.estimate if est else None) == (pytest.approx(want) if want else None)
    assert measures.skew(same).first()[0] is None
    assert estimators.extreme_quantile(same.frame()).first().quantile_bound is None


def test_presets_and_directions(spark, sf):
    """What must hold of the methods on skewed data with close inputs."""
    from deepsample.plans import experiments as x

    rows = x.w12_three_methods(spark, sf, runs=30, skews=(1, 7)).collect()
    got = {(r.dataset, r.method, r.agg): r.mean_aer for r in rows}
    assert got["skew7", "srs", "avg"] > got["skew1", "srs", "avg"]
    for agg in ("avg", "max"):
        assert got["skew7", "sub-space", agg] < got["skew7", "srs", agg]
    assert got["skew7", "neighbourhood", "max"] < 0.5 * got["skew7", "srs", "max"]
    # At equal initial draws; at equal cost the collateral units are better spent on plain draws (README).
    s = x.population(spark, sf, "skew7")
    n, exact = x._share(s, 0.05), measures.truth(s)
    error = lambda r: {e.agg: e.mean_aer for e in x.summary("", "", "", r, exact, []).collect()}["avg"]
    assert error(x.neighborhood_runs(s, [8], n, Quantile(0.95).value(s), 30)) <= error(x.srs_runs(s, [n], 30)) * 1.02
    by_fraction = {r.param["fraction"]: r for r in x.w10_fraction(spark, sf, runs=30, fractions=(0.1, 0.6), sets=("skew3",)).collect() if r.agg == "avg"}
    assert by_fraction[0.6].mean_aer < by_fraction[0.1].mean_aer and by_fraction[0.6].direct > by_fraction[0.1].direct
    by_k = {r.param["k"]: r.mean_aer for r in x.w05_k_eta(spark, sf, runs=60, ks=(2, 8), quantiles=(0.9,), sets=("skew3",)).collect() if r.agg == "avg"}
    assert by_k[8] < by_k[2]


def test_methods_are_compared_at_equal_cost(spark, sf):
    """The budget bounds the mean of all direct units, and every method spends the same, within a unit or 2 %."""
    from deepsample.plans import experiments as x

    rows = x.w13_size_sweep(spark, sf, runs=40, shares=(0.05, 0.1), sets=("docs", "priced")).collect() + x.w12_three_methods(spark, sf, runs=40, skews=(5,)).collect()
    for r in rows:
        same = {q.method: q.direct for q in rows if (q.workload, q.dataset, q.param, q.agg) == (r.workload, r.dataset, r.param, r.agg)}
        assert set(same) == {"srs", "neighbourhood", "sub-space"}
        assert max(same.values()) - min(same.values()) <= max(1.0, 0.02 * same["neighbourhood"])
        assert r.factor is None or r.method != "srs" or r.factor == 1.0
    assert all(r.direct <= r.param["budget"] for r in rows if r.method == "neighbourhood")


def test_draws_end_with_the_last_hit_that_counts(spark, sf, monkeypatch):
    from deepsample.plans import experiments as x

    s, eta, kept = x.population(spark, sf, "skew3"), 600.0, []
    total, initial = s.df.count(), neighborhood.initial
    monkeypatch.setattr(neighborhood, "initial", lambda *a, **b: kept.append(initial(*a, **b)) or kept[-1])
    want = sorted(map(tuple, x.neighborhood_runs(s, [2, 3], None, eta, 4).collect()))
    got = sorted(map(tuple, x.neighborhood_runs(s, [2, 3], total, eta, 4).collect()))
    assert got == want and kept[1].count() == kept[0].count() < 4 * total
    assert kept[1].groupBy("run").agg(F.count_if("hit").alias("l")).where("l <> 3").isEmpty()
    # Draws that reach further serve a smaller n.
    short = sorted(map(tuple, x.neighborhood_runs(s, [2, 3], 20, eta, 4).collect()))
    assert sorted(map(tuple, x.neighborhood_runs(s, [2, 3], 20, eta, 4, draws=kept[1]).collect())) == short != want


def test_spending_is_the_cost_of_every_prefix(spark, sf):
    from deepsample.plans import experiments as x

    s = x.population(spark, sf, "skew5")
    eta, k, runs = Quantile(0.9).value(s), 4, 6
    labelled = neighborhood.labelled_cells(s, eta)
    got = {r.draw_no: r.direct for r in x.spending(s, k, 60, eta, runs, labelled).collect()}
    draws = neighborhood.initial(s, k, 60, eta, by_runs=spark.range(runs).withColumnRenamed("id", "run"))
    nets = neighborhood.expand(draws, s, eta, labelled=labelled)
    for n in (1, 7, 20, 60):
        spent = neighborhood.costs(nets.where(F.col("draw_no") <= n), s, ["run"]).agg(F.avg("direct")).first()[0]
        assert got[n] == pytest.approx(spent)


@pytest.mark.parametrize("rule", ["global", "inverse", "fixed"])
def test_poststratified_by_brute_force(spark, sf, rule):
    s = fx.skew_source(spark, sf, 3, ("a2",))
    for k, step in ((8, 30.0), (4, 60.0), (3, 500.0)):
        nets = neighborhood.expand_adaptive(neighborhood.initial(s, k, None, 420.0), s, 420.0, neighborhood.Adaptive(step=step, lower=2, upper=20), k)
        rows = nets.collect()
        want, run_l = 0.0, sum(r.hit for r in rows)
        for level in {r.eta_level for r in rows}:
            own = [r for r in rows if r.eta_level == level]
            hits, rest = [r.net_sum / r.net_cnt for r in own if r.hit], [float(r.y) for r in own if not r.hit]
            plain = sum(hits + rest) / len(own)
            inverse = {"global": run_l == k and len(hits) >= 2, "inverse": len(hits) >= 2, "fixed": False}[rule]
            if inverse and rest:
                share = (len(hits) - 1) / (len(own) - 1)
                plain = share * sum(hits) / len(hits) + (1 - share) * sum(rest) / len(rest)
            want += plain * len(own) / len(rows)
        assert estimators.est_poststratified(nets, k, stratum_rule=rule).first().estimate == pytest.approx(want)


def test_moving_limits_save_units(spark, sf):
    from deepsample.plans import experiments as x

    rows = x.w09_poststrat(spark, sf, runs=10, steps=(0.0, 0.25), sets=("skew3",)).collect()
    by_step = {(r.agg, r.param["step"]): r for r in rows}
    assert by_step["avg", 0.0].saving == 0.0 and by_step["avg", 0.0].aer_change == 0.0
    for (agg, step), r in by_step.items():
        base = by_step[agg, 0.0]
        assert r.saving == pytest.approx(1 - r.direct / base.direct) and r.aer_change == pytest.approx(r.mean_aer - base.mean_aer)


def test_ranks_of_skewed_tied_and_text_values(spark):
    rng = __import__("random").Random(3)
    rows = [(i, rng.choice([None, 0.0, 1.0, 1e-9 * i, 10.0 ** rng.randint(-30, 30)]), rng.choice(["", "a", "é", "abcdefgh", "abcdefgi", None, str(i)])) for i in range(3000)]
    df = spark.createDataFrame(rows, "key long, v double, s string").repartition(7)
    for column, order in (("v", lambda r: (r[1] is not None, r[1] or 0.0, r[0])), ("s", lambda r: (r[2] is not None, (r[2] or "").encode(), r[0]))):
        got = {r.key: r.rank for r in global_rank(df, F.col(column), [column, "key"], "rank").collect()}
        assert got == {r[0]: n for n, r in enumerate(sorted(rows, key=order), 1)}
    bins = global_rank(spark.range(20_000).withColumn("v", F.exp(F.col("id") / 100.0)), F.col("v"), ["id"], "rank")
    assert bins.where("rank <> id + 1").count() == 0


def test_oversampling_widens_until_it_holds_enough(spark, sf):
    frame = fx.skew_source(spark, sf, 5).frame()
    rows, want = frame.count(), [r.key for r in srs(frame, 50).orderBy("draw_no").collect()]
    for factor in (0.01, 0.5, 1.0, 1.2, 100.0):
        assert [r.key for r in srs(frame, 50, oversample=factor, rows=rows).orderBy("draw_no").collect()] == want


def test_share_of_subspaces_by_key_equals_a_full_sort(spark, sf):
    parts = subspace.partition(fx.skew_source(spark, sf, 5, ("a2", "a6")))
    keys = sorted((r.u, r.subspace) for r in parts.select("subspace").distinct().withColumn("u", draw_key(42, "subspace", "subspace")).collect())
    for fraction in (0.001, 0.3, 0.77, 1.0):
        got = {r.subspace for r in subspace.choose(parts, fraction=fraction).collect()}
        assert got == {k for _, k in keys[: math.ceil(len(keys) * fraction)]}


def test_unsettled_components_raise(spark):
    from deepsample.operators import graph

    chain = spark.range(60).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    with pytest.raises(RuntimeError):
        graph.components(chain, one_task_links=0, max_rounds=1)
    assert graph.components(chain, one_task_links=0).where("root <> 0").count() == 0
    assert {tuple(r) for r in graph.components(chain, one_task_links=60).collect()} == {tuple(r) for r in graph.components(chain, one_task_links=59).collect()}


def test_workloads_read_whole_tables(spark, sf):
    from deepsample.plans import experiments as x
    from deepsample.sources.tables import load

    for name, table in (("skew3", "orders"), ("mixed3", "orders"), ("split3", "orders"), ("priced", "orders")):
        assert x.population(spark, sf, name).df.count() == load(spark, sf, table, ["o_orderkey"]).count()
    assert x.population(spark, sf, "skew3", small=True).df.count() == fx.SMALL
    n = load(spark, sf, "orders", ["o_orderkey"]).count()
    assert {r.param["n"] for r in x.w03_srs_skew(spark, sf, runs=2, skews=(1,)).collect()} == {int(n * 0.05)}


def test_plans_hold_no_row_at_a_time_python_and_limit_groups(spark, sf):
    s = fx.skew_source(spark, sf, 5, ("a2", "a6"))
    parts = subspace.partition(s)
    chosen = subspace.choose(parts, m=10)
    plan = subspace.sample(parts, chosen, 5, 5, 695.0)._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in plan and "BatchEvalPython" not in plan and "CartesianProduct" not in plan
    top = srs(s.frame(), 10)._jdf.queryExecution().executedPlan().toString()
    assert "TakeOrderedAndProject" in top


def test_w14_gives_the_variance_of_the_estimates(spark, sf):
    from deepsample.plans import experiments
    from deepsample.queries import workloads

    got = QUERIES["w14_variance"](spark, sf).collect()
    assert len(got) == 12 and {r.method for r in got} == {"srs", "neighbourhood", "sub-space"}
    assert all(r.cost_ms == pytest.approx(250 * r.direct) for r in got)
    share = {(r.dataset, r.method, r.agg): r.rel_variance for r in QUERIES["variance_by_method"](spark, sf).collect()}
    for name in ("sales", "skew1"):
        exact = experiments.measures.truth(experiments.population(spark, sf, name)).first()
        for r in got:
            if r.dataset == name:
                assert r.var_estimate == pytest.approx(share[name, r.method, r.agg] * exact[r.agg] ** 2, rel=1e-5, abs=1e-6 * exact[r.agg] ** 2)
    assert any(r.var_estimate > 0 for r in got)
    large = spark.createDataFrame([(123456789012.345,), (0.0,), (None,)], "v double").select(workloads._digits("v", "v")).collect()
    assert [r.v for r in large] == [123456800000.0, 0.0, None]
