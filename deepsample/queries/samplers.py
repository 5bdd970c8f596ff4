"""Queries of the sampling methods, their estimators and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deepsample.functions import measures
from deepsample.functions.draws import SEED, draw_key, key_sql, srs
from deepsample.operators import baselines, drilldown, estimators, neighborhood, neighbors, subspace
from deepsample.sources import fixtures as fx
from deepsample.sources.hidden import HiddenSource, InputAttr, is_hit

from .registry import query, r6

# Limits near the 95 % quantile of each population (any number would do: both twins use it).
ETA = {"skew5": 695.0, "skew3": 420.0, "sales": 60.0, "docs": 9000.0, "priced": 15000.0, "events": 150.0, "accounts": -900.0}
S5, S3 = fx.skew_sql(5), fx.skew_sql(3)


def _sources(spark: SparkSession, sf_dir: str) -> dict[str, HiddenSource]:
    return {
        "skew5": fx.skew_source(spark, sf_dir, 5),
        "sales": HiddenSource(fx.sales(spark, sf_dir), fx.numeric("n_orders")),
        "docs": HiddenSource(fx.docs(spark, sf_dir), fx.numeric("n_lines")),
        "priced": HiddenSource(fx.priced(spark, sf_dir), (InputAttr("year"), InputAttr("priority", "categorical", categories=fx.PRIORITY_LEVELS))),
        "events": HiddenSource(fx.events(spark, sf_dir), (InputAttr("event_type", "categorical"), InputAttr("hour"))),
    }


VIEWS = {"skew5": (S5, "a1"), "sales": (fx.sales_sql(), "n_orders"), "docs": (fx.DOCS_SQL, "n_lines"), "priced": (fx.PRICED_SQL, "year, priority"), "events": (fx.EVENTS_SQL, "event_type, hour")}


def _truth(view: str):
    @query(f"select count(y) as cnt, round(sum(y)::double / count(y), 6) as avg, max(y)::double as max, min(y)::double as min, sum(y)::double as sum from {VIEWS[view][0]} v", name=f"truth_{view}")
    def run(spark, sf_dir):
        return measures.truth(_sources(spark, sf_dir)[view]).select("cnt", r6("avg", "avg"), "max", "min", "sum")


for _view in VIEWS:
    _truth(_view)


@query(" union all ".join(f"select '{v}' as source, round(skewness_pop, 6) as skew from (select (avg(power(y::double - m, 3))) / power(var_pop(y::double), 1.5) as skewness_pop from (select y, avg(y::double) over () as m from {s} v) t) t" for v, (s, _) in VIEWS.items()))
def skew(spark, sf_dir):
    return fx.union_all([measures.skew(s).select(F.lit(v).alias("source"), r6("skew", "skew")) for v, s in _sources(spark, sf_dir).items()])


@query(
    " union all ".join(
        f"select '{v}' as source, round(sqrt(sum(ss - s * s / c)) / sqrt(sum(s * s / c) - power(sum(s), 2) / sum(c)), 6) as npe from (select count(*) as c, sum(y::double) as s, sum(y::double * y::double) as ss from {s} v group by {g}) t"
        for v, (s, g) in VIEWS.items()
    )
)
def npe(spark, sf_dir):
    return fx.union_all([measures.npe(s).select(F.lit(v).alias("source"), r6("npe", "npe")) for v, s in _sources(spark, sf_dir).items()])


def _draws_sql(view: str, n: int, seed: int = SEED) -> str:
    u = key_sql(seed, "srs", "key")
    return f"(select *, {u} as u from {view} v order by u, key limit {n})"


@query(f"select 'avg' as agg, round(sum(y)::double / count(y), 6) as estimate from {_draws_sql(S5, 500)} d")
def srs_avg(spark, sf_dir):
    return estimators.est_mean(srs(fx.skew_source(spark, sf_dir, 5).frame(), 500)).select("agg", r6("estimate", "estimate"))


@query(f"select 'max' as agg, max(y)::double as estimate from {_draws_sql(fx.EVENTS_SQL, 300)} d union all select 'min', min(y)::double from {_draws_sql(fx.EVENTS_SQL, 300)} d")
def srs_extremes(spark, sf_dir):
    d = srs(_sources(spark, sf_dir)["events"].frame(), 300)
    return estimators.est_max(d).unionByName(estimators.est_min(d))


@query(f"select draw_no, key, y::double as y from (select *, row_number() over (order by key) as pos, count(*) over () as n from {S5} v) r join (select i::int as draw_no, {key_sql(SEED, 'srs', 'i')} as u from range(1, 201) t(i)) d on r.pos = floor(d.u * r.n)::bigint + 1")
def srs_replace(spark, sf_dir):
    picks = srs(fx.skew_source(spark, sf_dir, 5).frame(), 200, replace=True)
    return picks.select("draw_no", "key", F.col("y").cast("double").alias("y"))


RUNS = 20


def _runs(spark: SparkSession, n: int = RUNS) -> DataFrame:
    return spark.range(n).withColumnRenamed("id", "run")


def run_draws(frame: DataFrame, runs: DataFrame, n: int) -> DataFrame:
    """n draws for each run, keyed by (run, key): one plan for all repetitions."""
    keyed = frame.crossJoin(F.broadcast(runs)).withColumn("u", draw_key(SEED, "srs", "run", "key"))
    return keyed.withColumn("draw_no", F.row_number().over(Window.partitionBy("run").orderBy("u", "key"))).where(F.col("draw_no") <= n)


_CURVE = f"""with s as (select * from {fx.skew_sql(3, small=True)} v), e as (select sum(y)::double / count(*) as truth from s),
d as (select run, key, y, row_number() over (partition by run order by {key_sql(SEED, 'srs', "run, key")}, key) as draw_no from s, range({RUNS}) t(run)),
c as (select run, draw_no, sum(y) over (partition by run order by draw_no rows unbounded preceding)::double / draw_no as m from d where draw_no <= 600),
a as (select draw_no, avg(abs(m - truth) / truth) as aer from c, e group by draw_no)"""


@query(_CURVE + " select draw_no::int as draw_no, round(aer, 6) as aer from a")
def srs_curve(spark, sf_dir):
    return _curve(spark, sf_dir).select("draw_no", r6("aer", "aer"))


def _curve(spark, sf_dir):
    s = fx.skew_source(spark, sf_dir, 3, small=True)
    means = measures.running_means(run_draws(s.frame(), _runs(spark), 600), ["run"])
    exact = measures.truth(s).select(F.col("avg").alias("truth"))
    return means.crossJoin(F.broadcast(exact)).groupBy("draw_no").agg(F.avg(measures.aer(F.col("avg"), F.col("truth"))).alias("aer"))


@query(_CURVE + " select 'first' as rule, min(draw_no)::int as n from a where aer <= 0.1 union all select 'stays', (coalesce(max(draw_no) filter (aer > 0.1), 0) + 1)::int from a")
def least_sample(spark, sf_dir):
    c = _curve(spark, sf_dir)
    return measures.least_sample(c, 0.1).select(F.lit("first").alias("rule"), F.col("n").cast("int").alias("n")).unionByName(measures.least_sample(c, 0.1, "stays").select(F.lit("stays").alias("rule"), F.col("n").cast("int").alias("n")))


def _tree_source(spark, sf_dir):
    return HiddenSource(fx.events(spark, sf_dir), (InputAttr("event_type", "categorical"), InputAttr("hour"), InputAttr("day")))


def _tree_sql(kind: str) -> str:
    return f"select (3 - grouping(event_type) - grouping(hour) - grouping(day))::int as level, event_type as in_event_type, hour as in_hour, day as in_day, count(*) as cnt from {fx.EVENTS_SQL} v group by {kind}(event_type, hour, day)"


@query(_tree_sql("rollup"))
def query_tree(spark, sf_dir):
    return _tree_source(spark, sf_dir).prefix_counts()


@query(_tree_sql("cube"))
def query_tree_any_order(spark, sf_dir):
    return _tree_source(spark, sf_dir).prefix_counts("any")


@query(
    f"""with f as (select *, {key_sql(SEED, 'page', 'key')} as u from {fx.PRICED_SQL} v), p as (select row_number() over (order by priority, year) - 1 as probe_id, priority, year from (select distinct priority, year from f) t),
h as (select probe_id, count(*) over (partition by probe_id) as total, row_number() over (partition by probe_id order by u, key) as page_row, key, y::double as y from f join p using (priority, year))
select probe_id, total, total > 10 as overflow, page_row::int as page_row, key, y from h where page_row <= 10"""
)
def form_probe(spark, sf_dir):
    source = HiddenSource(fx.priced(spark, sf_dir), (InputAttr("priority", "categorical"), InputAttr("year")), page_size=10)
    probes = source.frame().select("in_priority", "in_year").distinct().withColumn("probe_id", F.row_number().over(Window.orderBy("in_priority", "in_year")).cast("long") - 1)  # years x priorities
    return source.probe(probes).withColumn("y", F.col("y").cast("double"))


# --- drill-down walks ---------------------------------------------------------------------------------------------
N_WALKS, PAGE = 400, 20


def _walks_sql() -> str:
    dom = lambda c: f"d_{c} as (select {c}, (row_number() over (order by {c}) - 1)::int as pos, count(*) over () as n from (select distinct {c} from f) t)"
    u = lambda tag: key_sql(SEED, tag, "w.walk")
    return f"""f as (select key, y, event_type, hour, day from {fx.EVENTS_SQL} v), {dom('event_type')}, {dom('hour')}, {dom('day')},
c1 as (select event_type, count(*) as n1 from f group by all), c2 as (select event_type, hour, count(*) as n2 from f group by all), c3 as (select event_type, hour, day, count(*) as n3 from f group by all),
v as (select w.walk, a.event_type, b.hour, c.day, a.n as sa, b.n as sb, c.n as sc from range({N_WALKS}) w(walk)
  join d_event_type a on a.pos = floor({u('walk-in_event_type')} * a.n) join d_hour b on b.pos = floor({u('walk-in_hour')} * b.n) join d_day c on c.pos = floor({u('walk-in_day')} * c.n)),
e0 as (select v.*, coalesce(n1, 0) as n1, coalesce(n2, 0) as n2, coalesce(n3, 0) as n3 from v left join c1 using (event_type) left join c2 using (event_type, hour) left join c3 using (event_type, hour, day)),
e1 as (select *, case when n1 <= {PAGE} then 1 when n2 <= {PAGE} then 2 else 3 end as stop_level from e0),
e as (select *, case stop_level when 1 then n1 when 2 then n2 else n3 end as cnt, (case stop_level when 1 then sa when 2 then sa * sb else sa * sb * sc end)::double as domain_product from e1),
r as (select e.walk, f.key, f.y, row_number() over (partition by e.walk order by f.key) as rn, floor({key_sql(SEED, 'walk-pick', 'e.walk')} * e.cnt) + 1 as pick from e join f on e.event_type = f.event_type and (stop_level < 2 or e.hour = f.hour) and (stop_level < 3 or e.day = f.day)),
w as (select e.walk, stop_level::int as stop_level, cnt, domain_product, stop_level::bigint as queries, case when cnt = 0 then 'dead' when cnt > {PAGE} then 'overflow' else 'stop' end as fate, key, y::double as y from e left join (select * from r where rn = pick) r on r.walk = e.walk)"""


def _walked(spark, sf_dir):
    return drilldown.walks(_tree_source(spark, sf_dir), N_WALKS, page_size=PAGE)


@query(f"with {_walks_sql()} select * from w")
def drilldown_walks(spark, sf_dir):
    return _walked(spark, sf_dir).withColumn("y", F.col("y").cast("double"))


@query(f"with {_walks_sql()}, a as (select *, domain_product * cnt as weight from w where cnt > 0), b as (select *, weight / max(weight) over () as accept from a) select walk, key, y, round(accept, 6) as accept from b where {key_sql(SEED, 'walk-accept', 'walk')} < accept")
def drilldown_rejected(spark, sf_dir):
    return drilldown.reject(_walked(spark, sf_dir)).select("walk", "key", F.col("y").cast("double").alias("y"), r6("accept", "accept"))


@query(f"with {_walks_sql()}, a as (select *, least(1.0, domain_product * cnt / 20000.0) as accept from w where cnt > 0) select 'scaled' as rejection, count(*) as accepted, round(avg(y), 6) as avg_y from a where {key_sql(SEED, 'walk-accept', 'walk')} < accept union all select 'none', count(*), round(avg(y), 6) from a")
def drilldown_rejection_variants(spark, sf_dir):
    w = _walked(spark, sf_dir)
    kinds = [("scaled", drilldown.reject(w, "scaled", scale=20000.0)), ("none", drilldown.reject(w, "none"))]
    return fx.union_all([d.agg(F.lit(k).alias("rejection"), F.count(F.lit(1)).alias("accepted"), F.round(F.avg(F.col("y").cast("double")), 6).alias("avg_y")) for k, d in kinds])


@query(f"with {_walks_sql()} select round(avg(domain_product * cnt), 6) as size, sum(queries)::bigint as queries from w")
def drilldown_size(spark, sf_dir):
    w = _walked(spark, sf_dir)
    return drilldown.est_size(w).crossJoin(w.agg(F.sum("queries").alias("queries"))).select(r6("size", "size"), "queries")


@query()
def drilldown_random_order(spark, sf_dir):
    """Walks with an order of inputs of their own; held against brute force in the tests."""
    return drilldown.reject(drilldown.walks(_tree_source(spark, sf_dir), N_WALKS, order="random", page_size=PAGE)).select("walk", "stop_level", "cnt", "key")


@query()
def srs_by_walks(spark, sf_dir):
    """The baseline with real walks in place of ideal draws."""
    return baselines.srs_estimate(HiddenSource(fx.events(spark, sf_dir), (InputAttr("event_type", "categorical"), InputAttr("hour"), InputAttr("day")), page_size=PAGE), 100, mode="walks", n_walks=2000)


# --- cells and neighbourhoods -------------------------------------------------------------------------------------
@query(f"select 'skew5' as source, a1 as cell, count(*) as cnt, sum(y)::double as sum_y, max(y)::double as max_y, min(y)::double as min_y, count(*) filter (y > {ETA['skew5']}) as hits, (sum(y) filter (y > {ETA['skew5']}))::double as hit_sum from {S5} v group by a1 union all select 'sales', n_orders, count(*), sum(y)::double, max(y)::double, min(y)::double, count(*) filter (y > {ETA['sales']}), (sum(y) filter (y > {ETA['sales']}))::double from {fx.sales_sql()} v group by n_orders")
def cell_table(spark, sf_dir):
    src = _sources(spark, sf_dir)
    return fx.union_all(
        [src[s].cells([ETA[s]]).select(F.lit(s).alias("source"), F.col(c).alias("cell"), "cnt", *[F.col(x).cast("double").alias(x) for x in ("sum_y", "max_y", "min_y")], F.col("hits_0").alias("hits"), F.col("hit_sum_0").cast("double").alias("hit_sum")) for s, c in (("skew5", "in_a1"), ("sales", "in_n_orders"))]
    )


@query(f"with c as (select distinct a1, a2 from {S5} v) select concat_ws('|', x.a1, x.a2) as cell, concat_ws('|', y.a1, y.a2) as neighbor, case when x.a1 = y.a1 and x.a2 = y.a2 then 'immediate' else 'collateral' end as kind from c x join c y on abs(x.a1 - y.a1) + abs(x.a2 - y.a2) <= 1")
def neighbors_numeric(spark, sf_dir):
    s = fx.skew_source(spark, sf_dir, 5, ("a1", "a2"))
    return neighbors.pairs(s, s.cells())


_CATEGORY = "case when priority in ('1-URGENT', '2-HIGH') then 'high' when priority in ('3-MEDIUM', '4-NOT SPECIFIED') then 'medium' else 'low' end"


@query(f"with c as (select distinct priority, {_CATEGORY} as g, status from {fx.PRICED_SQL} v) select concat_ws('|', x.priority, x.status) as cell, concat_ws('|', y.priority, y.status) as neighbor, case when x.priority = y.priority and x.status = y.status then 'immediate' else 'collateral' end as kind from c x join c y on (x.g = y.g and x.status = y.status) or (x.priority = y.priority and x.status = y.status)")
def neighbors_categorical(spark, sf_dir):
    s = HiddenSource(fx.priced(spark, sf_dir), (InputAttr("priority", "categorical", categories=fx.PRIORITY_LEVELS), InputAttr("status", "categorical")))
    return neighbors.pairs(s, s.cells(), kinds=("categorical",))


@query(f"with c as (select distinct year, priority, {_CATEGORY} as g from {fx.PRICED_SQL} v) select concat_ws('|', x.year, x.priority) as cell, concat_ws('|', y.year, y.priority) as neighbor, case when x.year = y.year and x.priority = y.priority then 'immediate' else 'collateral' end as kind from c x join c y on (x.year = y.year and x.g = y.g) or (abs(x.year - y.year) <= 1 and x.priority = y.priority)")
def neighbors_mixed(spark, sf_dir):
    s = _sources(spark, sf_dir)["priced"]
    return neighbors.pairs(s, s.cells())


# --- worked example -----------------------------------------------------------------------------------------------
#: Only the last two of the ten steps have dearer orders, and they lie side by side.
DEAR = 36_000
SAMPLES = {"s1": (1, 2), "s2": (3, 9), "s3": (4, 10), "s4": (9, 10)}
_SAMPLE_VALUES = ", ".join(f"('{s}', {k})" for s, ks in SAMPLES.items() for k in ks)


@query(
    f"""with p as (select * from {fx.STEPS10_SQL} v), h as (select count(*) as m, sum(y)::double as t from p where y > {DEAR}), d as (select s.sample, p.key, p.y::double as y, p.y > {DEAR} as hit from (values {_SAMPLE_VALUES}) s(sample, key) join p using (key)),
n as (select sample, case when hit then 'net' else '#' || key end as network, case when hit then h.m else 1 end as m, case when hit then h.t else y end as t from d, h),
a as (select distinct sample, network, m, t, 1 - list_aggregate(list_transform(range(2), lambda i: (10 - m - i)::double / (10 - i)), 'product') as alpha from n)
select sample, round((select avg(y) from d where d.sample = a.sample), 6) as srs, round(sum(t / alpha) / 10, 6) as ht, round(sum(t / (floor(alpha * 100) / 100)) / 10, 6) as ht_two_digits, round((select avg(t / m) from n where n.sample = a.sample), 6) as network_mean from a group by sample"""
)
def worked_example(spark, sf_dir):
    """Four samples of two from ten price steps of the orders: plain mean, Horvitz-Thompson (exact, and with cut probabilities), mean of network means."""
    source = HiddenSource(fx.steps10(spark, sf_dir), fx.numeric("pos"))
    picks = spark.createDataFrame([(s, k) for s, ks in SAMPLES.items() for k in ks], "sample string, key long")
    draws = source.frame().join(picks, "key").withColumn("hit", is_hit(F.col("y"), DEAR))
    nets = neighborhood.expand(draws, source, DEAR)
    by = ["sample"]
    kinds = {"srs": estimators.est_mean(draws, by), "ht": estimators.est_network_ht(nets, 10, 2, by), "ht_two_digits": estimators.est_network_ht(nets, 10, 2, by, alpha_digits=2), "network_mean": estimators.est_network_mean(nets, by)}
    out = None
    for name, e in kinds.items():
        e = e.select("sample", r6("estimate", name))
        out = e if out is None else out.join(e, "sample")
    return out


# --- cluster and neighbourhood samplers ---------------------------------------------------------------------------
def _networks_sql(view: str, cell: str, eta: float, side: str = "upper") -> str:
    """cells(cell, hits, hs, hx, hn), net(cell, network, net_cnt, net_sum, net_max, net_min) by closure over one numeric input."""
    hit = f"y > {eta}" if side == "upper" else f"y < {eta}"
    return f"""v as (select key, y, {cell} as cell, {hit} as hit from {view} v0), act as (select cell, count(*) as hits, sum(y)::double as hs, max(y)::double as hx, min(y)::double as hn from v where hit group by cell),
reach as (select cell as a, cell as b from act union select r.a, t.cell from reach r join act t on abs(t.cell - r.b) <= 1),
comp as (select a as cell, min(b::varchar) as network from reach group by a),
net as (select c.cell, c.network, a0.hits as cell_hits, s.* exclude (network) from comp c join act a0 using (cell) join (select network, sum(hits)::bigint as net_cnt, sum(hs) as net_sum, max(hx) as net_max, min(hn) as net_min, count(*) as net_cells from comp join act using (cell) group by network) s on s.network = c.network)"""


def _nets_sql(view: str, cell: str, eta: float, n: int | None, k: int | None, side: str = "upper") -> str:
    """nets(draw_no, key, y, hit, net_cnt, net_sum, net_max, net_min, network, l, size, stop_rule)."""
    limit = f"where draw_no <= {n}" if n else ""
    stop = f"where coalesce(before, 0) < {k}" if k else ""
    return f"""with recursive {_networks_sql(view, cell, eta, side)},
d0 as (select *, row_number() over (order by {key_sql(SEED, 'srs', 'key')}, key) as draw_no from v), d1 as (select * from d0 {limit}),
d2 as (select *, sum(hit::int) over (order by draw_no rows between unbounded preceding and 1 preceding) as before from d1), d as (select * exclude (before) from d2 {stop}),
r as (select count(*) filter (hit) as l, count(*) as size from d),
nets as (select d.draw_no, d.key, d.y::double as y, d.hit, d.cell, case when hit then n.network else '#' || d.key end as network, case when hit then net_cnt else 1 end as net_cnt, case when hit then net_sum else d.y::double end as net_sum,
  case when hit then net_max else d.y::double end as net_max, case when hit then net_min else d.y::double end as net_min, cell_hits, net_cells, l, size, case when l = {k if k else -1} then 'hits' else 'cap' end as stop_rule from d left join net n using (cell), r)"""


@query(f"with recursive {_networks_sql(S5, 'a1', ETA['skew5'])} select cell, network, cell_hits, net_cnt, round(net_sum, 4) as net_sum, net_max, net_min, net_cells from net")
def cluster_networks(spark, sf_dir):
    s = _sources(spark, sf_dir)["skew5"]
    n = neighborhood.labelled_cells(s, ETA["skew5"])
    return n.select(F.col("in_a1").alias("cell"), "network", "cell_hits", "net_cnt", F.round(F.col("net_sum").cast("double"), 4).alias("net_sum"), *[F.col(c).cast("double").alias(c) for c in ("net_max", "net_min")], "net_cells")


@query(_nets_sql(fx.sales_sql(), "n_orders", ETA["sales"], 60, None) + ", t as (select distinct network, net_cnt, net_sum from nets), c as (select count(*) as n from v) select 'avg' as agg, round(sum(net_sum / (1 - (select product(greatest(0, c.n - net_cnt - i)::double / (c.n - i)) from range(60) g(i)))) / any_value(c.n), 6) as estimate from t, c")
def cluster_ht(spark, sf_dir):
    s = _sources(spark, sf_dir)["sales"]
    nets = neighborhood.cluster_sample(s, 60, ETA["sales"])
    return estimators.est_network_ht(nets, s.frame().count(), 60).select("agg", r6("estimate", "estimate"))


@query(_nets_sql(fx.sales_sql(), "n_orders", ETA["sales"], 60, None) + " select 'avg' as agg, round(avg(net_sum / net_cnt), 6) as estimate from nets")
def cluster_mean(spark, sf_dir):
    return estimators.est_network_mean(neighborhood.cluster_sample(_sources(spark, sf_dir)["sales"], 60, ETA["sales"])).select("agg", r6("estimate", "estimate"))


K = 8


@query(_nets_sql(S5, "a1", ETA["skew5"], None, K) + " select draw_no::int as draw_no, key, y, hit, l, size, stop_rule from nets")
def initial_hits_rule(spark, sf_dir):
    d = neighborhood.initial(_sources(spark, sf_dir)["skew5"], K, None, ETA["skew5"])
    return d.select("draw_no", "key", F.col("y").cast("double").alias("y"), "hit", "l", "size", "stop_rule")


@query(_nets_sql(fx.DOCS_SQL, "n_lines", ETA["docs"], 50, K) + " select draw_no::int as draw_no, key, y, hit, l, size, stop_rule from nets")
def initial_cap_rule(spark, sf_dir):
    d = neighborhood.initial(_sources(spark, sf_dir)["docs"], K, 50, ETA["docs"])
    return d.select("draw_no", "key", F.col("y").cast("double").alias("y"), "hit", "l", "size", "stop_rule")


_RULE1 = "(case when n = 1 or l = n then network_mean else (l - 1)::double / (n - 1) * coalesce(hit_mean, 0) + (1 - (l - 1)::double / (n - 1)) * ordinary_mean end)"
_PARTS = "(select count(*) filter (hit) as l, count(*) as n, avg(net_sum / net_cnt) filter (hit) as hit_mean, avg(y) filter (not hit) as ordinary_mean, avg(net_sum / net_cnt) as network_mean from nets)"


def _nets(spark, sf_dir, name, k, n, side="upper"):
    s = _sources(spark, sf_dir)[name]
    return s, neighborhood.expand(neighborhood.initial(s, k, n, ETA[name], side=side), s, ETA[name], side)


@query(_nets_sql(S5, "a1", ETA["skew5"], None, K) + f" select 'rule1' as estimator, round({_RULE1}, 6) as estimate from {_PARTS} p union all select 'rule2', round(network_mean, 6) from {_PARTS} p")
def neighborhood_fixed(spark, sf_dir):
    _, nets = _nets(spark, sf_dir, "skew5", K, None)
    return fx.union_all([e.select(F.lit(n).alias("estimator"), r6("estimate", "estimate")) for n, e in (("rule1", estimators.est_rule1(nets)), ("rule2", estimators.est_rule2(nets)))])


def _combined_sql(view: str, cell: str, eta: float, n: int) -> str:
    return _nets_sql(view, cell, eta, n, K) + f" select 'avg' as agg, round(case when l = {K} then {_RULE1} else network_mean end, 6) as estimate from {_PARTS} p"


@query(_combined_sql(fx.sales_sql(), "n_orders", ETA["sales"], 100))
def neighborhood_combined(spark, sf_dir):
    _, nets = _nets(spark, sf_dir, "sales", K, 100)
    return estimators.est_combined(nets, K).select("agg", r6("estimate", "estimate"))


@query(_combined_sql(fx.DOCS_SQL, "n_lines", ETA["docs"], 80))
def neighborhood_combined_docs(spark, sf_dir):
    _, nets = _nets(spark, sf_dir, "docs", K, 80)
    return estimators.est_combined(nets, K).select("agg", r6("estimate", "estimate"))


@query(_nets_sql(fx.DOCS_SQL, "n_lines", ETA["docs"], 80, K) + " select max(net_max) as max, min(net_min) as min, max(y) as initial_max from nets")
def neighborhood_extremes(spark, sf_dir):
    _, nets = _nets(spark, sf_dir, "docs", K, 80)
    return nets.agg(F.max(F.col("net_max").cast("double")).alias("max"), F.min(F.col("net_min").cast("double")).alias("min"), F.max(F.col("y").cast("double")).alias("initial_max"))


@query(_nets_sql(fx.ACCOUNTS_SQL, "nation", ETA["accounts"], 150, K, "lower") + f" select min(net_min) as min, round((select case when l = {K} then {_RULE1} else network_mean end from {_PARTS} p), 6) as avg from nets")
def neighborhood_lower(spark, sf_dir):
    """A lower limit: expansion around small values serves MIN."""
    s = HiddenSource(fx.accounts(spark, sf_dir), fx.numeric("nation"))
    nets = neighborhood.expand(neighborhood.initial(s, K, 150, ETA["accounts"], side="lower"), s, ETA["accounts"], "lower")
    return nets.agg(F.min(F.col("net_min").cast("double")).alias("min")).crossJoin(estimators.est_combined(nets, K)).select("min", r6("estimate", "avg"))


@query(
    _nets_sql(fx.DOCS_SQL, "n_lines", ETA["docs"], 80, K)
    + """, rc as (select distinct t.cell from (select distinct network from nets where hit) n join net t using (network)), nb as (select distinct cell + d as cell from rc, (values (-1), (0), (1)) x(d)),
al as (select cell, count(*) as cnt, max(y)::double as mx, min(y)::double as mn from v group by cell) select sum(cnt)::bigint as examined, max(mx) as max, min(mn) as min from al join nb using (cell)"""
)
def neighborhood_examined(spark, sf_dir):
    """Extremes over all records that the expansion looked at, and their number."""
    s, nets = _nets(spark, sf_dir, "docs", K, 80)
    return neighborhood.examined(nets, s, neighborhood.labelled_cells(s, ETA["docs"]))


@query()
def neighborhood_from_walks(spark, sf_dir):
    """Initial draws by real walks in place of ideal ones."""
    s = HiddenSource(fx.events(spark, sf_dir), (InputAttr("event_type", "categorical"), InputAttr("hour"), InputAttr("day")), page_size=PAGE)
    accepted = drilldown.reject(drilldown.walks(s, 2000))
    nets = neighborhood.expand(neighborhood.initial_from_walks(s, accepted, K, 200, ETA["events"]), s, ETA["events"])
    return estimators.est_combined(nets, K).select("agg", r6("estimate", "estimate"))


ADAPTIVE = neighborhood.Adaptive(step=30.0, lower=2, upper=20)


@query()
def neighborhood_adaptive(spark, sf_dir):
    """The limit moves after every expansion; held against a sequential brute force in the tests."""
    s = fx.skew_source(spark, sf_dir, 3, ("a2",))
    d = neighborhood.initial(s, K, None, ETA["skew3"])
    return neighborhood.expand_adaptive(d, s, ETA["skew3"], ADAPTIVE, K).select("draw_no", "key", "hit", "eta_level", "net_cnt", r6("net_sum", "net_sum"))


@query()
def neighborhood_poststratified(spark, sf_dir):
    """Estimates by strata of limit values under three readings of the rule; held against brute force in the tests."""
    s = fx.skew_source(spark, sf_dir, 3, ("a2",))
    nets = neighborhood.expand_adaptive(neighborhood.initial(s, K, None, ETA["skew3"]), s, ETA["skew3"], ADAPTIVE, K)
    return fx.union_all([estimators.est_poststratified(nets, K, stratum_rule=r).select(F.lit(r).alias("stratum_rule"), r6("estimate", "estimate")) for r in ("global", "inverse", "fixed")])


#: Draws and most hits of each setting, and the price above which an order is a hit (about one in twenty).
_SETTINGS, _DEAR = ((60, 8), (150, 8), (200, 10), (100, 2), (30, 12)), 32813
_GRID = f"(select priority, count(*)::int as n_rows, count(*) filter (y > {_DEAR})::int as n_hits, n, k from {fx.PRICED_SQL} v, (values {', '.join(map(str, _SETTINGS))}) s(n, k) where y is not null group by priority, n, k having count(*) >= n)"


@query(
    f"""select priority, n_rows, n_hits, n, k, round((select sum(exp(lgamma(n_hits + 1) - lgamma(j + 1) - lgamma(n_hits - j + 1) + lgamma(n_rows - n_hits + 1) - lgamma(n - j + 1) - lgamma(n_rows - n_hits - n + j + 1) - lgamma(n_rows + 1) + lgamma(n + 1) + lgamma(n_rows - n + 1)))
from (select j from range(k + 1) t(j) where j <= n_hits and j <= n and n - j <= n_rows - n_hits) t), 6) as bias_factor from {_GRID} g"""
)
def bias_factor(spark, sf_dir):
    """Of the orders of each priority: the chance that a sample holds at most k dear ones."""
    counted = fx.priced(spark, sf_dir).where("y is not null").groupBy("priority").agg(F.count(F.lit(1)).cast("int").alias("n_rows"), F.count_if(F.col("y") > _DEAR).cast("int").alias("n_hits"))
    settings = spark.createDataFrame(list(_SETTINGS), "n int, k int")
    grid = counted.crossJoin(F.broadcast(settings)).where("n_rows >= n")
    return grid.select("priority", "n_rows", "n_hits", "n", "k", r6(measures.bias_factor(F.col("n_rows"), F.col("n_hits"), F.col("n"), F.col("k")), "bias_factor"))


# --- sub-space sampler --------------------------------------------------------------------------------------------
N1 = N2 = 5


def _sub_sql(view: str, key: str, eta: float, m: int | None = None, fraction: float | None = None, where: str = "true", by: str = "", side: str = ">") -> str:
    """s(subspace, rn, key, y, hit, phase) and g(subspace, n_i, n, n2, q, s, s0, y1, y2)."""
    take = f"limit {m}" if m is not None else ""
    ranked = f"row_number() over (order by {key_sql(SEED, 'subspace', 'subspace')}, subspace)"
    chosen = f"(select subspace, {ranked} as r, count(*) over () as big_m from (select distinct subspace from p) t order by r {take})"
    cut = f"where r <= ceil(big_m * {fraction})" if fraction is not None else ""
    return f"""p as (select *, {key} as subspace from {view} v where {where}), ch as (select subspace from {chosen} c {cut}),
rk as (select p.*, row_number() over (partition by subspace order by {key_sql(SEED, 'record', 'key')}, key) as rn, y {side} {eta} as hit from p join ch using (subspace)),
fl as (select *, bool_or(hit and rn <= {N1}) over (partition by subspace) as second from rk where rn <= {N1 + N2}),
s as (select *, case when rn <= {N1} then 1 else 2 end as phase from fl where rn <= {N1} or second),
sz as (select subspace, count(*) as n_i from p join ch using (subspace) group by subspace),
g as (select sz.subspace, n_i, n, n2, q, s, s0, y1, y2, max_y, min_y from sz join (select subspace, count(*) as n, count(*) filter (phase = 2) as n2, count(*) filter (hit) as q, sum(y)::double as s, coalesce(sum(y) filter (not hit), 0)::double as s0, (max(y) filter (rn = 1))::double as y1, (max(y) filter (rn = 2))::double as y2, max(y)::double as max_y, min(y)::double as min_y from s group by subspace) x using (subspace))"""


def _ratio_sql(b: str, n: str) -> str:
    return f"(case when q <= 0 then 1.0 when q > {b} or q > {n} then 0.0 else list_aggregate(list_transform(range(q), lambda j: greatest(0, {b} - j)::double / ({n} - j)), 'product') end)"


_TOTAL = f""", h as (select *, case when n2 > 0 then {_ratio_sql('n2', 'n')} else 0.0 end as h, case when n2 > 0 then case when q > n - 2 then 0.0 else least(1.0, {_ratio_sql('n2', '(n - 2)')}) end else 0.0 end as gg from g),
t as (select *, case when n >= n_i then s when n <= 1 then n_i * s else (n_i::double * (n_i - 1) / (n * (n - 1)) / (1 - h) * ((n - 1) * s - (n - q - 1) * s0) + n_i::double * (n_i - 1) / (n * (n - 1)) * (1 - gg) / (1 - h) * (n - q - 1) * s0) / (n_i - 1) end as total from h)"""


def _sub(spark, sf_dir, source=None, fraction=0.3, m=None, eta=ETA["skew5"], width=1, attrs=None):
    s = source or fx.skew_source(spark, sf_dir, 5, ("a2", "a6"))
    parts = subspace.partition(s, width, attrs)
    chosen = subspace.choose(parts, m=m, fraction=None if m is not None else fraction)
    sampled = subspace.sample(parts, chosen, N1, N2, eta)
    sized = subspace.sizes(parts, chosen)
    return parts, chosen, sampled, sized, subspace.groups(sampled, sized)


_A2A6 = "concat_ws('|', floor(a2 / 5)::bigint, floor(a6 / 5)::bigint)"
_SUB5 = _sub_sql(S5, _A2A6, ETA["skew5"], fraction=0.3)


def _sub5(spark, sf_dir):
    return _sub(spark, sf_dir, width=5)


@query(f"with {_SUB5} select subspace from ch")
def subspace_choose(spark, sf_dir):
    return _sub5(spark, sf_dir)[1]


@query(f"with {_SUB5} select subspace, rn::int as rn, key, y::double as y, hit, phase::int as phase from s")
def subspace_sample(spark, sf_dir):
    return _sub5(spark, sf_dir)[2].select("subspace", "rn", "key", F.col("y").cast("double").alias("y"), "hit", "phase")


@query(f"with {_SUB5}, t as (select *, n_i::double / n * s as total from g) select subspace, n_i, n, round(total, 6) as total from t")
def subspace_naive(spark, sf_dir):
    return estimators.est_expansion(_sub5(spark, sf_dir)[4]).select("subspace", "n_i", "n", r6("total", "total"))


@query(f"with {_SUB5} select subspace, n_i, round(case when y2 is null then y1 * n_i else y1 + y2 * (1 - 1.0::double / n_i) / (1.0::double / n_i) end, 6) as total from g")
def subspace_two_draw(spark, sf_dir):
    return estimators.est_two_draw(_sub5(spark, sf_dir)[4]).select("subspace", "n_i", r6("total", "total"))


@query(f"with {_SUB5}{_TOTAL} select subspace, n_i, n, n2, q, round(total, 6) as total from t")
def subspace_totals(spark, sf_dir):
    return estimators.est_subspace_total(_sub5(spark, sf_dir)[4]).select("subspace", "n_i", "n", "n2", "q", r6("total", "total"))


@query(f"with {_SUB5}{_TOTAL} select subspace, round(total, 6) as total from t")
def subspace_pairs(spark, sf_dir):
    """The sum over ordered pairs must equal the closed form."""
    _, _, sampled, _, groups = _sub5(spark, sf_dir)
    return estimators.est_pairs(sampled, groups).select("subspace", r6("total", "total"))


@query(f"with {_SUB5}{_TOTAL} select 'avg' as agg, round(sum(total) / sum(n_i), 6) as estimate from t")
def subspace_avg(spark, sf_dir):
    return estimators.est_subspace_avg(estimators.est_subspace_total(_sub5(spark, sf_dir)[4])).select("agg", r6("estimate", "estimate"))


@query(f"with {_SUB5} select max(max_y) as max, min(min_y) as min from g")
def subspace_extremes(spark, sf_dir):
    return _sub5(spark, sf_dir)[4].agg(F.max("max_y").cast("double").alias("max"), F.min("min_y").cast("double").alias("min"))


@query(f"with {_sub_sql(S5, _A2A6, ETA['skew5'], fraction=0.3, where='a2 < 25')}{_TOTAL} select 'avg' as agg, round(sum(total) / sum(n_i), 6) as estimate from t")
def subspace_where_pushed(spark, sf_dir):
    s = fx.skew_source(spark, sf_dir, 5, ("a2", "a6")).where("a2 < 25")
    return estimators.est_subspace_avg(estimators.est_subspace_total(_sub(spark, sf_dir, s, width=5)[4])).select("agg", r6("estimate", "estimate"))


def _residual_sql() -> str:
    with_value = lambda v: _TOTAL.replace(", h as", f", h{v} as").replace("from g)", f"from g{v})").replace("t as (", f"t{v} as (").replace("from h)", f"from h{v})")
    g = lambda v, e: f", g{v} as (select sz.subspace, n_i, n, n2, q, s, s0 from sz join (select subspace, count(*) as n, count(*) filter (phase = 2) as n2, count(*) filter (hit) as q, sum({e})::double as s, coalesce(sum({e}) filter (not hit), 0)::double as s0 from s group by subspace) x using (subspace))"
    return f"with {_SUB5}{g(1, '(case when sel < 0.4 then y else 0 end)')}{g(2, '(case when sel < 0.4 then 1 else 0 end)')}{with_value(1)}{with_value(2)} select 'avg' as agg, round((select sum(total) from t1) / (select sum(total) from t2), 6) as estimate"


@query(_residual_sql())
def subspace_where_residual(spark, sf_dir):
    """A predicate the form cannot answer: the ratio of the estimated totals of y and of 1 over records that satisfy it."""
    s = fx.skew_source(spark, sf_dir, 5, ("a2", "a6"), extra=("sel",)).where("sel < 0.4", mode="residual")
    _, _, sampled, sized, _ = _sub(spark, sf_dir, s, width=5)
    total = lambda value: estimators.est_subspace_total(subspace.groups(sampled, sized, value=value)).agg(F.sum("total").alias("t"))
    above, below = total(F.when(F.col("keep"), F.col("y")).otherwise(0)), total(F.when(F.col("keep"), 1).otherwise(0))
    return above.withColumnRenamed("t", "a").crossJoin(below).select(F.lit("avg").alias("agg"), r6(F.col("a") / F.col("t"), "estimate"))


def _priced_sub(spark, sf_dir):
    s = _sources(spark, sf_dir)["priced"]
    return s, _sub(spark, sf_dir, s, eta=ETA["priced"], fraction=0.5)


_PRICED_SUB = _sub_sql(fx.PRICED_SQL, "concat_ws('|', year, priority)", ETA["priced"], fraction=0.5)


@query(f"with {_PRICED_SUB} select round(sum(n_i) * (select count(distinct subspace) from p) / count(*)::double, 6) as size from sz")
def size_from_subspaces(spark, sf_dir):
    _, (parts, _, _, sized, _) = _priced_sub(spark, sf_dir)
    return subspace.est_size(sized, parts.agg(F.count_distinct("subspace").alias("M"))).select(r6("size", "size"))


@query(f"with {_PRICED_SUB}{_TOTAL}, z as (select sum(n_i) * (select count(distinct subspace) from p) / count(*)::double as size from sz) select 'sum' as agg, round(sum(total) / sum(n_i) * any_value(size), 4) as estimate from t, z")
def sum_from_avg(spark, sf_dir):
    _, (parts, _, _, sized, groups) = _priced_sub(spark, sf_dir)
    avg = estimators.est_subspace_avg(estimators.est_subspace_total(groups))
    size = subspace.est_size(sized, parts.agg(F.count_distinct("subspace").alias("M")))
    return estimators.est_sum(avg, size).select("agg", F.round("estimate", 4).alias("estimate"))


@query(
    f"""with d as (select y::double as y from {_draws_sql(S5, 200)} v), a as (select avg(y) as m, var_pop(y) as v, max(y) as hi, min(y) as lo from d)
select 'max' as side, 'chebyshev' as bound, hi as extreme, round(least(1, greatest(0, 1 - v / power(hi - m, 2))), 6) as quantile_bound from a union all select 'max', 'cantelli', hi, round(1 - v / (v + power(hi - m, 2)), 6) from a
union all select 'min', 'chebyshev', lo, round(1 - least(1, greatest(0, 1 - v / power(lo - m, 2))), 6) from a union all select 'min', 'cantelli', lo, round(v / (v + power(lo - m, 2)), 6) from a"""
)
def extreme_quantile(spark, sf_dir):
    d = srs(fx.skew_source(spark, sf_dir, 5).frame(), 200)
    return fx.union_all([estimators.extreme_quantile(d, side, bound).select(F.lit(side).alias("side"), F.lit(bound).alias("bound"), "extreme", r6("quantile_bound", "quantile_bound")) for side in ("max", "min") for bound in ("chebyshev", "cantelli")])


@query(f"select round((select avg((y <= (select max(y) from {_draws_sql(S5, 200)} d))::int::double) from {S5} v), 6) as quantile")
def extreme_true_quantile(spark, sf_dir):
    s = fx.skew_source(spark, sf_dir, 5)
    top = srs(s.frame(), 200).agg(F.max("y").alias("top"))
    return s.frame().crossJoin(F.broadcast(top)).agg(r6(F.avg((F.col("y") <= F.col("top")).cast("double")), "quantile"))


@query(
    _nets_sql(S5, "a1", ETA["skew5"], None, K)
    + """, se as (select network, cell, count(*) as seeds, any_value(cell_hits) as ch, any_value(net_cnt) as nc, any_value(net_cells) as ncell from nets where hit group by all), pn as (select network, sum(seeds) as seeds, sum(ch) as sc, any_value(nc) as nc, any_value(ncell) as ncell from se group by network),
sp as (select coalesce(sum(nc - sc), 0) as collateral, coalesce(sum(sc - seeds), 0) as associated, coalesce(sum(ncell * 2), 0) as probed from pn), c as (select count(*) as n_initial, count(*) filter (hit) as l_hits from nets)
select n_initial, l_hits, (n_initial + collateral)::bigint as direct, associated::bigint as associated, (n_initial + collateral + associated)::bigint as total_sample, (n_initial + probed)::bigint as queries, ((n_initial + collateral) * 250)::double as cost_ms from c, sp"""
)
def costs(spark, sf_dir):
    s, nets = _nets(spark, sf_dir, "skew5", K, None)
    return neighborhood.costs(nets, s)


@query(f"with {_SUB5} select sum(a)::bigint as direct, sum(n)::bigint as associated, sum(a + n)::bigint as total_sample, sum(a)::bigint as queries, (sum(a) * 250)::double as cost_ms from (select n, greatest(1, ceil(n / 50.0)) as a from g) x")
def subspace_costs(spark, sf_dir):
    _, _, sampled, sized, _ = _sub5(spark, sf_dir)
    return subspace.costs(sampled, sized)


@query(
    f"""with f as (select * from {fx.FARES_SQL} v where region in ('AMERICA', 'EUROPE')), {_sub_sql('f', "concat_ws('|', nation, year)", 450000.0, fraction=0.3)}{_TOTAL},
e as (select sum(y)::double / count(*) as truth from f) select round(sum(total) / sum(n_i), 6) as estimate, round(any_value(truth), 6) as truth, round(abs(sum(total) / sum(n_i) - any_value(truth)) / any_value(truth), 6) as aer from t, e"""
)
def fares_by_region(spark, sf_dir):
    s = HiddenSource(fx.fares(spark, sf_dir).where(F.col("region").isin("AMERICA", "EUROPE")), (InputAttr("nation", "categorical"), InputAttr("year")))
    est = estimators.est_subspace_avg(estimators.est_subspace_total(_sub(spark, sf_dir, s, eta=450000.0)[4]))
    exact = measures.truth(s).select(F.col("avg").alias("truth"))
    return est.crossJoin(exact).select(r6("estimate", "estimate"), r6("truth", "truth"), r6(measures.aer(F.col("estimate"), F.col("truth")), "aer"))


@query(
    f"""with v as (select * from {S5} v0), k as (select sum(y) filter (y > {ETA['skew5']})::double as os, count(*) filter (y > {ETA['skew5']}) as oc, count(*) as n, min(y)::double as lo, max(y)::double as hi from v),
st as (select y, a3, row_number() over (partition by a3 order by {key_sql(SEED, 'stratified', 'key')}, key) as r, count(*) over (partition by a3) as nh from v),
sm as (select a3, any_value(nh) as nh, sum(y)::double / count(*) as m from st where r <= 5 group by a3),
o as (select sum(y)::double / count(*) as m from (select y from v where not y > {ETA['skew5']} order by {key_sql(SEED, 'outlier', 'key')}, key limit 200) t),
c as (select a1, count(*) as c from v group by a1), w as (select sum(c * power(c::double, -0.5)) as w from c),
b as (select y::double as y, least(1.0, 200 * power(c::double, -0.5) / w) as p, key from v join c using (a1), w),
hb as (select least(19, floor((y::double - lo) / ((hi - lo) / 20))) as bin, count(*) as c, any_value(lo) as lo, any_value(hi) as hi from v, k group by 1)
select 'stratified' as method, round(sum(m * nh) / sum(nh), 6) as estimate from sm union all select 'outlier_index', round((os + m * (n - oc)) / n, 6) from k, o
union all select 'density_biased', round(sum(y / p) / sum(1 / p), 6) from b where {key_sql(SEED, 'density', 'key')} < p union all select 'histogram', round(sum((lo + (bin + 0.5) * (hi - lo) / 20) * c) / sum(c), 6) from hb"""
)
def adaptive_outlier_baselines(spark, sf_dir):
    s = fx.skew_source(spark, sf_dir, 5, extra=("a3",))
    kinds = {"stratified": baselines.stratified_srs(s, "a3", 5), "outlier_index": baselines.outlier_index(s, ETA["skew5"], 200), "density_biased": baselines.density_biased(s, 200), "histogram": baselines.histogram_avg(s)}
    return fx.union_all([d.select(F.lit(k).alias("method"), r6("estimate", "estimate")) for k, d in kinds.items()])
