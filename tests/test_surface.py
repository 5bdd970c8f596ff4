"""API, SQL entry, form source, sinks and streams."""

import datetime
import time

import pytest
from pyspark.sql import functions as F

from deepsample.functions import measures
from deepsample.operators import subspace
from deepsample.operators.joins import asof_join, interval_join, range_join
from deepsample.operators.neighborhood import Adaptive, Quantile
from deepsample.plans import api
from deepsample.queries import QUERIES
from deepsample.sources import fixtures as fx
from deepsample.sources.form import QueryFormSource
from deepsample.sources.hidden import HiddenSource, InputAttr
from deepsample.sources.sinks import materialize, write_estimates
from deepsample.sources.tables import load
from deepsample.streaming import windows
from deepsample.streaming.stop_rule import StopRule, stop_rule


def test_builder(spark, sf):
    s = fx.skew_source(spark, sf, 3, ("a2",))
    exact = measures.truth(s).first()
    for how in (api.Srs(300), api.Srs(60, mode="walks"), api.Neighborhood(n=300), api.Neighborhood(policy=Adaptive(20.0)), api.SubSpace(fraction=1.0, n1=20, n2=20)):
        rows = {r["agg"]: r for r in api.approx(s).agg("avg", "max", "sum").method(how).run().collect()}
        assert rows["avg"].estimate == pytest.approx(exact.avg, rel=0.5)
        assert rows["max"].estimate <= exact.max and 0 <= rows["max"].quantile_bound <= 1
        assert rows["sum"].estimate == pytest.approx(exact.sum, rel=0.6) and rows["avg"].cost_ms > 0
    cheap = api.approx(s).method(api.SubSpace()).limit_ms(2500).run().first()
    assert cheap.direct <= 10
    assert Quantile(0.95, over="pilot", size=200).value(s) > Quantile(0.5).value(s)
    with pytest.raises(ValueError):
        api.approx(s).agg("median")


def test_sql_entry(spark, sf):
    s = HiddenSource(fx.priced(spark, sf), (InputAttr("year"), InputAttr("status", "categorical")), extra=("priority",))
    got = api.approx_sql("select avg(y) from t where year >= 1997", s, api.SubSpace(fraction=1.0, n1=400, n2=400)).first()
    exact = s.df.where("year >= 1997").agg(F.avg("y")).first()[0]
    assert got.estimate == pytest.approx(float(exact), rel=1e-3)
    grouped = api.approx_sql("select priority, max(y) from t group by priority", s, api.SubSpace(fraction=1.0, n1=400, n2=400)).collect()
    assert {r.priority: r.estimate for r in grouped} == {r.priority: float(r.m) for r in s.df.groupBy("priority").agg(F.max("y").alias("m")).collect()}
    for bad in ("select y from t", "select a, avg(y) from t", "select avg(z) from t"):
        with pytest.raises(ValueError):
            api.approx_sql(bad, s)


def test_api_queries_run(spark, sf):
    assert QUERIES["api_sql"](spark, sf).count() == 5
    assert QUERIES["srs_by_walks"](spark, sf).count() == 3
    e = load(spark, sf, "events")
    got = {r.event_type: r for r in QUERIES["sketch_report"](spark, sf).collect()}
    for r in e.groupBy("event_type").agg(F.count_distinct("user_id").alias("u")).collect():
        assert got[r.event_type].users == pytest.approx(r.u, rel=0.1) and got[r.event_type].users_hll == pytest.approx(r.u, rel=0.1)


def test_form_source(spark, sf):
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(QueryFormSource)
    form = spark.read.format("query_form").option("path", f"{sf}/orders.parquet").load()
    orders = load(spark, sf, "orders")
    assert form.where("o_orderstatus = 'F'").count() == orders.where("o_orderstatus = 'F'").count()
    two = spark.read.format("query_form").option("path", f"{sf}/orders.parquet").option("page_size", 10).option("max_pages", 2).load()
    assert two.where("o_orderstatus = 'F'").count() == 20


def test_form_pages_totals_quota_and_filters(spark, sf):
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(QueryFormSource)
    orders = load(spark, sf, "orders")
    read = lambda **o: spark.read.format("query_form").options(path=f"{sf}/orders.parquet", **o).load()
    for where in ("o_orderkey <= 100", "o_orderkey > 1000", "o_orderstatus in ('F', 'P')", "o_orderkey > 10 and o_orderkey <= 50 and o_orderstatus in ('O')"):
        form = read().where(where)
        assert form.count() == orders.where(where).count()
        plan = form._jdf.queryExecution().optimizedPlan().toString()
        assert "Filter" not in plan or "isnotnull" in plan.lower()
    total = orders.where("o_orderstatus = 'F'").count()
    pages = [read(meta="true", page_size=10, max_pages=1, page=n).where("o_orderstatus = 'F'").collect() for n in (1, 2, -(-total // 10))]
    assert all(r._total == total for p in pages for r in p) and [{r._page for r in p} for p in pages] == [{1}, {2}, {-(-total // 10)}]
    assert [{r._overflow for r in p} for p in pages] == [{True}, {True}, {False}] and len(pages[-1]) == (total - 1) % 10 + 1
    every = read(meta="true", page_size=10, max_pages=10**6).where("o_orderstatus = 'F'")
    assert every.count() == total and {r.o_orderkey for p in pages[:2] for r in p} <= {r.o_orderkey for r in every.collect()}
    assert read(page_size=10, max_pages=3, quota=3).where("o_orderstatus = 'F'").count() == 30
    with pytest.raises(Exception, match="quota"):
        read(page_size=10, max_pages=4, quota=3).where("o_orderstatus = 'F'").collect()


def test_grouped_estimates_of_all_methods(spark, sf):
    s = HiddenSource(fx.priced(spark, sf), (InputAttr("year"), InputAttr("status", "categorical")), extra=("priority",))
    exact = {r.priority: r for r in measures.truth(HiddenSource(s.df, s.inputs, extra=("priority",)), ["priority"]).collect()}
    whole = (api.Srs(10**6), api.SubSpace(fraction=1.0, n1=10**6, n2=1, eta=15000.0), api.Neighborhood(k=None, n=10**6, eta=1e12))
    for how in whole:  # samples of everything are exact
        got = api.approx(s).agg("avg", "max", "min").group_by("priority").method(how).run().collect()
        assert len(got) == 3 * len(exact)
        for r in got:
            assert r.estimate == pytest.approx(exact[r.priority][r.agg]) and r.direct > 0 and r.cost_ms == r.direct * 250.0
    few = api.approx(s).group_by("priority").method(api.Neighborhood(k=3, n=20, eta=15000.0)).run().collect()
    assert {r.priority for r in few} == set(exact) and all(r.direct >= 1 for r in few)


def test_presets_domains_pages_and_observation(spark, sf):
    s = fx.skew_source(spark, sf, 5, ("a2", "a6"))
    for near, spaces in api.PRESETS.values():
        for how in (near, spaces):
            assert api.approx(s).method(how).run().first().estimate > 0
    out, seen = api.approx(s).agg("avg", "max").method(api.SubSpace(eta=695.0)).observed()
    rows = out.collect()
    assert seen.get["rows"] == 2 and seen.get["direct"] == rows[0].direct and seen.get["cost_ms"] == rows[0].cost_ms
    parts = subspace.partition(s)
    domain = spark.range(50).crossJoin(spark.range(50).withColumnRenamed("id", "j")).select(F.concat_ws("|", "id", "j").alias("subspace"))
    chosen = subspace.choose(parts, fraction=0.5, domain=domain)
    sized = subspace.sizes(parts, chosen)
    assert chosen.count() == 1250 and sized.count() == 1250 and sized.where("n_i = 0").count() > 0
    limited = subspace.sample(parts, chosen, 5, 5, 0.0, pages=2, page_size=3)  # every record is a hit, so phase two follows
    assert limited.groupBy("subspace").count().agg(F.max("count")).first()[0] <= 6


def test_built_in_sampling_and_hints(spark, sf):
    o = load(spark, sf, "orders", ["o_orderkey", "o_orderstatus"])
    n = o.count()
    for share in (0.1, 0.5):
        a, b = o.sample(share, 7), o.sample(share, 7)
        assert abs(a.count() - share * n) < 5 * (n * share * (1 - share)) ** 0.5 and a.exceptAll(b).isEmpty()
    by = {r.o_orderstatus: r["count"] for r in o.sampleBy("o_orderstatus", {"F": 0.5, "O": 0.0}, 7).groupBy("o_orderstatus").count().collect()}
    assert set(by) == {"F"}
    c, nation = load(spark, sf, "customer", ["c_nationkey"]), load(spark, sf, "nation", ["n_nationkey"])
    for hint, node in (("broadcast", "BroadcastHashJoin"), ("merge", "SortMergeJoin"), ("shuffle_hash", "ShuffledHashJoin")):
        assert node in c.join(nation.hint(hint), F.col("c_nationkey") == F.col("n_nationkey"))._jdf.queryExecution().executedPlan().toString()


def test_text_and_columnar_formats(spark, sf, tmp_path):
    events = load(spark, sf, "events").limit(50).withColumn("ts", F.col("ts").cast("timestamp"))
    want = sorted(map(tuple, events.collect()))
    events.write.option("header", True).option("timestampFormat", "yyyy-MM-dd'T'HH:mm:ss.SSSSSS").csv(str(tmp_path / "events.csv"))
    events.write.orc(str(tmp_path / "events.orc"))
    assert sorted(map(tuple, load(spark, str(tmp_path), "events", format="csv", schema=windows.EVENT_SCHEMA).collect())) == want
    assert sorted(map(tuple, load(spark, str(tmp_path), "events", format="orc").collect())) == want


def test_late_rows_are_counted(spark, tmp_path):
    rows = [(i, f"2024-01-01 {h:02}:00:00") for i, h in enumerate((1, 5, 9, 2))]
    for n, (i, ts) in enumerate(rows):
        spark.createDataFrame([(i, ts, 1, "click", 1.0, "{}")], "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(str(tmp_path / "e"))
        time.sleep(1.1)  # files are taken by their times
    got = windows.window_estimates(windows.stream_events(spark, str(tmp_path / "e")))
    q = got.writeStream.outputMode("append").format("memory").queryName("late").trigger(availableNow=True).start()
    q.awaitTermination()
    assert windows.dropped_late(q) == 1


def test_sinks_and_layouts(spark, sf, tmp_path):
    s = fx.skew_source(spark, sf, 3)
    est = api.approx(s).method(api.SubSpace()).run()
    write_estimates(est, str(tmp_path / "e"))
    write_estimates(est, str(tmp_path / "c"), "csv")
    write_estimates(est, "", "noop")
    assert spark.read.parquet(str(tmp_path / "e")).count() == 1
    for by in ("draw", "inputs"):
        materialize(s, str(tmp_path / by), by, buckets=4)
        assert spark.read.parquet(str(tmp_path / by)).count() == s.frame().count()
    events = load(spark, sf, "events").limit(50)
    events.write.json(str(tmp_path / "events.json"))
    assert load(spark, str(tmp_path), "events", format="json", schema=windows.EVENT_SCHEMA).count() == 50
    with pytest.raises(ValueError):
        load(spark, str(tmp_path), "events", format="json")


def test_joins_by_brute_force(spark):
    a = spark.createDataFrame([(1, 0.0), (1, 4.9), (2, 10.0)], "k int, x double")
    b = spark.createDataFrame([(1, 5.0), (1, -5.0), (2, 15.1)], "k int, z double")
    assert {(r.x, r.z) for r in range_join(a, b, "x", "z", 5.0, ["k"]).collect()} == {(0.0, 5.0), (0.0, -5.0), (4.9, 5.0)}
    spans = spark.createDataFrame([(7, 4.0, 10.0), (8, 10.0, 11.0)], "s int, b double, e double")
    assert {(r.x, r.s) for r in interval_join(a, spans, "x", "b", "e", 3.0).collect()} == {(4.9, 7), (10.0, 8)}
    stats = spark.createDataFrame([(1, 1.0, "p"), (1, 4.9, "q")], "k int, x double, v string")
    assert {(r.k, r.x, r.v) for r in asof_join(a, stats, "x", ["k"], ["v"]).collect()} == {(1, 0.0, None), (1, 4.9, "q"), (2, 10.0, None)}


@pytest.fixture(scope="module")
def event_files(spark, sf, tmp_path_factory):
    """The events in time order, as three files."""
    at = tmp_path_factory.mktemp("events")
    e = load(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    edges = e.approxQuantile("event_id", [0.33, 0.66], 0)
    for i, p in enumerate((F.col("event_id") <= edges[0], (F.col("event_id") > edges[0]) & (F.col("event_id") <= edges[1]), F.col("event_id") > edges[1])):
        e.where(p).coalesce(1).write.mode("append").parquet(str(at))
    return str(at), e


def _drain(stream, name, mode="append"):
    q = stream.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def test_stream_windows_equal_batch(spark, event_files):
    path, batch = event_files
    for name, how in (("tumbling", {}), ("sliding", {"slide": "30 minutes"}), ("sessions", {"gap": "20 minutes"})):
        got = _drain(windows.window_estimates(windows.once_each(windows.stream_events(spark, path, 9), "30 days" if name != "sessions" else "1 second"), lateness=None, **how), name, "complete" if name != "sessions" else "append")
        want = windows.window_estimates(batch, **how)
        if name == "sessions":  # append mode sends a session when the watermark has passed it; the last ones stay open
            closed = batch.agg(F.max("ts")).first()[0] - datetime.timedelta(minutes=5)
            got, want = got.where(F.col("window_end") < closed), want.where(F.col("window_end") < closed)
            assert want.count() > 5
        assert sorted(map(tuple, got.collect()), key=repr) == sorted(map(tuple, want.collect()), key=repr)


def test_stream_joins_and_cells(spark, event_files, tmp_path):
    path, batch = event_files
    kinds = spark.createDataFrame([("click", "light"), ("purchase", "heavy")], "event_type string, category string")
    got = _drain(windows.with_categories(windows.stream_events(spark, path), kinds), "joined")
    assert got.where("category = 'heavy'").count() == batch.where("event_type = 'purchase'").count()
    e = windows.stream_events(spark, path, 9)
    pairs = _drain(windows.follow_ups(e.where("event_type = 'click'"), e.where("event_type = 'purchase'"), "6 hours", "30 days"), "pairs")
    want = windows.follow_ups(batch.where("event_type = 'click'"), batch.where("event_type = 'purchase'"), "6 hours")
    assert sorted(map(tuple, pairs.collect())) == sorted(map(tuple, want.collect()))
    cells = windows.CellTable(str(tmp_path / "cells"))
    q = windows.stream_events(spark, path).writeStream.foreachBatch(cells.merge).trigger(availableNow=True).start()
    q.awaitTermination()
    last = q.lastProgress["batchId"] if q.lastProgress else 2
    got = cells.version(spark, last).agg(F.sum("cnt"), F.max("max_y")).first()
    assert got[0] == batch.count() and float(got[1]) == pytest.approx(batch.agg(F.max("value")).first()[0])


def test_stop_rule_on_a_stream(spark, event_files):
    path, batch = event_files
    k, n, eta = 3, 40, 120.0
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    got = {r.key: r for r in _drain(stop_rule(windows.stream_events(spark, path), k, n, eta), "stopped").collect()}
    rule = StopRule(k, n, eta)
    for key in got:
        l = size = 0  # noqa: E741
        hit = rest = 0.0
        for r in batch.where(F.col("event_type") == key).orderBy("ts", "event_id").collect():
            size += 1
            if r.value > eta:
                l, hit = l + 1, hit + r.value  # noqa: E741
            else:
                rest += r.value
            if l == k or size == n:
                break
        assert (got[key].l, got[key].size) == (l, size) and got[key].estimate == pytest.approx(rule.estimate(l, size, hit, rest))
    assert len(got) == 5


def test_sql_functions(spark, sf):
    from deepsample.functions.draws import draw_key
    from deepsample.operators import estimators, subspace
    from deepsample.plans import functions_sql

    functions_sql.register(spark)
    s = fx.skew_source(spark, sf, 5, ("a6",))
    parts = subspace.partition(s, 10)
    parts.createOrReplaceTempView("parts")
    assert spark.sql("select max(abs(draw_key('42', 'record', cast(key as string)) - u)) from (select *, 0D as u from parts)").first()[0] <= 1
    parts.withColumn("u", draw_key(42, "record", "key")).withColumn("v", F.expr("draw_key('42', 'record', cast(key as string))")).createOrReplaceTempView("keyed")
    assert spark.sql("select count(*) from keyed where u <> v").first()[0] == 0
    got = spark.sql("select * from two_phase(table(select subspace, key, cast(y as double) as y, u from keyed) partition by subspace order by (u, key), 5, 5, 695D)")
    want = subspace.sample(parts, subspace.choose(parts, fraction=1.0), 5, 5, 695.0).select("subspace", "rn", "key", F.col("y").cast("double"), "hit", "phase")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    chosen = subspace.choose(parts, fraction=1.0)
    sample = subspace.sample(parts, chosen, 5, 5, 695.0)
    groups = subspace.groups(sample, subspace.sizes(parts, chosen))
    sample.select("subspace", F.col("y").cast("double").alias("y"), "hit").join(groups.select("subspace", "n_i", "n2"), "subspace").createOrReplaceTempView("sampled")
    by_pairs = {r.subspace: r.t for r in spark.sql("select subspace, pair_total(y, hit, n_i, n2) as t from sampled group by subspace").collect()}
    for r in estimators.est_subspace_total(groups).collect():
        assert by_pairs[r.subspace] == pytest.approx(r.total)


def test_remaining_measures(spark, sf):
    from deepsample.operators import estimators

    a = spark.createDataFrame([(1, 100.0, 0.10), (2, 80.0, 0.20)], "run int, direct double, aer double")
    b = spark.createDataFrame([(1, 65.0, 0.15), (2, 80.0, 0.10)], "run int, direct double, aer double")
    got = {r.run: (round(r.saving, 6), round(r.aer_change, 6)) for r in measures.tradeoff(a, b, ["run"]).collect()}
    assert got == {1: (0.35, 0.05), 2: (0.0, -0.1)}
    assert spark.range(1).select(measures.factor(F.lit(0.4), F.lit(0.1)), measures.factor(F.lit(0.4), F.lit(0.0))).first()[:] == (4.0, None)
    est = spark.createDataFrame([(float(x),) for x in (9, 10, 11)], "estimate double")
    r = estimators.interval(est).first()
    assert r.mean == 10 and r.low == pytest.approx(10 - 1.959964 / 3**0.5, abs=1e-4)
    s = fx.skew_source(spark, sf, 3)
    assert measures.npe(s, kind="ms").first()[0] > 0 and measures.quantile_of(s, 1e12).first()[0] == 1.0
    assert measures.variance(est.withColumn("m", F.lit(1)), ["m"]).first().variance == 1.0


def test_workloads_reduce_repetitions_only(monkeypatch):
    """Beside the repetitions only the limits are given, which the SQL twins need as numbers; no grid is cut."""
    from deepsample.plans import experiments
    from deepsample.queries import QUERIES, workloads

    monkeypatch.setattr(workloads, "_flat", lambda df, params=(): experiments.union_of_nothing)
    for name in ("w03_srs_skew", "w05_k_eta", "w07_skew", "w08_bias", "w09_poststrat", "w10_fraction", "w11_subspace_skew", "w12_three_methods", "w13_size_sweep", "w14_variance", "w15_proximity", "w17_selectivity", "w18_control"):
        given = {}
        monkeypatch.setattr(experiments, name, lambda spark, sf_dir, **how: given.update(how))  # noqa: B023
        monkeypatch.setattr(experiments, "union_of_nothing", type("Nothing", (), {"withColumnRenamed": lambda self, *a: self})(), raising=False)
        QUERIES[name](None, None)
        assert "runs" in given and set(given) <= {"runs", "etas"}
