"""The experiment workloads as queries, each with its SQL twin: the draws are hashes, so every run can be told again in SQL.

The twins' limits are the numbers of ETAS, near the 95 % quantile of each population at scale factor 0.01 (the workloads themselves take
the quantile unless told otherwise). Only the number of repetitions is reduced here.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from deepsample.functions.draws import SEED, key_sql
from deepsample.plans import experiments
from deepsample.sources import fixtures as fx

from .registry import query, r6
from .samplers import _RULE1, _TOTAL

K, N1, N2 = experiments.K, experiments.N1, experiments.N2
_LOG20 = 2.995732273553991
ETAS = {f"skew{g}": round(100 * _LOG20 ** fx.EXPONENTS[g][1], 4) for g in fx.SKEWS} | {"sales": 4811.0, "docs": 7387.0, "priced": 32813.0, "events": 147.0}
ETAS |= {f"skew5.{a}": ETAS["skew5"] for a in (*fx.NOISE, "a6")} | {f"docs.{a}": ETAS["docs"] for a in ("n_lines", "wbin", "lang", "source", "langxsource")}
QUANTILES = {0.80: 1.6094379124341003, 0.85: 1.8971199848858813, 0.90: 2.302585092994046, 0.95: _LOG20}
GRID = {(f"skew{g}", q): round(100 * x ** fx.EXPONENTS[g][1], 4) for g in fx.SKEWS for q, x in QUANTILES.items()} | {("sales", 0.80): 1187.0, ("sales", 0.85): 1658.0, ("sales", 0.90): 2656.0, ("sales", 0.95): 4811.0}

_PRIORITY = "case when priority in ('1-URGENT', '2-HIGH') then 'high' when priority in ('3-MEDIUM', '4-NOT SPECIFIED') then 'medium' else 'low' end"
#: Inputs of each population: (name, numeric or the SQL of its category).
INPUTS = {"sales": [("n_orders", None)], "docs": [("n_lines", None)], "priced": [("year", None), ("priority", _PRIORITY), ("status", "status")], "events": [("event_type", "event_type"), ("hour", None)]}
INPUTS |= {f"skew{g}": [("a2", None)] for g in fx.SKEWS} | {f"skew5.{a}": [(a, None)] for a in (*fx.NOISE, "a6")}
INPUTS |= {"docs.n_lines": [("n_lines", None)], "docs.wbin": [("wbin", None)], "docs.lang": [("lang", "lang")], "docs.source": [("source", "source")], "docs.langxsource": [("lang", "lang"), ("source", "source")]}


def _view(name: str) -> str:
    base = name.partition(".")[0]
    return {"sales": fx.sales_sql(), "docs": fx.DOCS_SQL, "priced": fx.PRICED_SQL, "events": fx.EVENTS_SQL}.get(base) or fx.skew_sql(int(base[4:]))


def _population(name: str, eta: float, where: str = "true") -> str:
    """CTEs v (key, y, inputs x0.., categories c0.., cell, hit), tr (exact answers), net (cell, network, sums of its network)."""
    inputs = INPUTS[name]
    text = [f"coalesce({a}::varchar, '(null)')" if c else a for a, c in inputs]
    cats = [f"coalesce(({c})::varchar, '(null)')" if c else "0" for _, c in inputs]
    columns = ", ".join(f"{t} as x{i}, {c} as c{i}" for i, (t, c) in enumerate(zip(text, cats)))
    cell = "concat_ws('|', " + ", ".join(text) + ")"
    others = lambda i: "".join(f" and p.x{j} = q.x{j}" for j in range(len(inputs)) if j != i)
    beside = " or ".join((f"(p.c{i} = q.c{i}" if c else f"(abs(p.x{i} - q.x{i}) <= 1") + others(i) + ")" for i, (_, c) in enumerate(inputs))
    xs = ", ".join(f"x{i}, c{i}" for i in range(len(inputs)))
    return f"""v as (select key, y, {columns}, {cell} as cell, y > {eta} as hit from {_view(name)} v0 where {where}),
tr as (select count(*) as cnt, sum(y)::double / count(*) as avg, max(y)::double as max from v),
act as (select cell, {xs}, count(*) as hits, sum(y)::double as hs, max(y)::double as hx from v where hit group by all),
beside as (select p.cell as a, q.cell as b from act p join act q on {beside}),
reach as (select cell as a, cell as b from act union select r.a, t.b from reach r join beside t on r.b = t.a),
comp as (select a as cell, min(b) as network from reach group by a),
net as (select c.cell, c.network, a0.hits as cell_hits, s.net_cnt, s.net_sum, s.net_max from comp c join act a0 using (cell)
  join (select network, sum(hits)::bigint as net_cnt, sum(hs) as net_sum, max(hx) as net_max from comp join act using (cell) group by network) s on s.network = c.network)"""


def _draws(runs: int) -> str:
    """CTE d0 (run, draw_no and the record)."""
    return f"d0 as (select run, v.*, row_number() over (partition by run order by {key_sql(SEED, 'srs', 'run, key')}, key) as draw_no from v, range({runs}) t(run))"


def _nets(draws: str, by: str, limit: str) -> str:
    """CTEs nets and nb (by, direct, associated, avg, max) of draws (by, draw_no, hits before) with draw_no up to limit."""
    return f"""nets as (select d.*, case when hit then network else '#' || key end as network, case when hit then net_cnt else 1 end as net_cnt, case when hit then net_sum else d.y::double end as net_sum,
  case when hit then net_max else d.y::double end as net_max, cell_hits from {draws} d left join net using (cell) {limit}),
parts as (select {by}, count(*) filter (hit) as l, count(*) as n, avg(net_sum / net_cnt) filter (hit) as hit_mean, avg(y::double) filter (not hit) as ordinary_mean, avg(net_sum / net_cnt) as network_mean, max(net_max) as max from nets group by {by}),
sc as (select {by}, sum(nc - ch) as collateral, sum(ch - seeds) as associated from (select {by}, network, any_value(net_cnt) as nc, sum(ch) as ch, sum(seeds) as seeds
  from (select {by}, network, cell, any_value(net_cnt) as net_cnt, any_value(cell_hits) as ch, count(*) as seeds from nets where hit group by {by}, network, cell) x group by {by}, network) z group by {by}),
nb as (select *, case when l = k then {_RULE1} else network_mean end as avg, n + coalesce(collateral, 0) as direct, coalesce(associated, 0) as assoc from (select * from parts left join sc using ({by})) z)"""


def _plain(n: str) -> str:
    """CTE sp (run, n, avg, max, direct) of plain samples; n is a list of sizes in SQL."""
    return f"sp as (select run, s.n, sum(y)::double / count(*) as avg, max(y)::double as max, s.n::double as direct from d0 join {n} s(n) on draw_no <= s.n group by run, s.n)"


def _sub(subspace: str, eta: float, runs: int, take: str) -> str:
    """CTEs up to st (run, subspace, r, m, n_i, n, total, max_y) of the two-phase sampler; take bounds the rank r of a run's sub-spaces."""
    return f"""pp as (select *, {subspace} as subspace from v), ks as (select run, subspace, row_number() over (partition by run order by {key_sql(SEED, 'subspace', 'run, subspace')}, subspace) as r, count(*) over (partition by run) as m
  from (select distinct subspace from pp) a, range({runs}) t(run)),
rk as (select run, subspace, key, y, y > {eta} as hit, row_number() over (partition by run, subspace order by {key_sql(SEED, 'record', 'run, key')}, key) as rn, count(*) over (partition by run, subspace) as n_i, r, m from pp join (select * from ks where {take}) c using (subspace)),
fl as (select *, bool_or(hit and rn <= {N1}) over (partition by run, subspace) as second from rk where rn <= {N1 + N2}),
s as (select *, case when rn <= {N1} then 1 else 2 end as phase from fl where rn <= {N1} or second),
g as (select run, subspace, any_value(r) as r, any_value(m) as m, any_value(n_i) as n_i, count(*) as n, count(*) filter (phase = 2) as n2, count(*) filter (hit) as q, sum(y)::double as s, coalesce(sum(y) filter (not hit), 0)::double as s0, max(y)::double as max_y from s group by run, subspace){_TOTAL}"""


def _judged(frame: str, by: str, more: str = "") -> str:
    """Select (by, agg, run_count, mean_aer, direct, associated) from a CTE with avg, max, direct and assoc for each run; more: further figures of @."""
    one = lambda agg: f"select {by}'{agg}' as agg, count(*) as run_count, avg(abs(f.{agg} - tr.{agg}) / abs(tr.{agg})) as aer, var_samp(f.{agg}) / power(any_value(tr.{agg}), 2) as rel_var, avg(f.direct)::double as direct, avg(assoc)::double as associated{more.replace('@', agg)} from {frame} f, tr group by all"
    return f"({one('avg')} union all {one('max')})"


def _digits(c, name: str):
    """A double rounded to seven digits, whatever its size, as squares of a measure differ beyond them."""
    c = F.col(c).cast("double")
    return F.when(c.isNotNull(), F.format_string("%.6e", c)).cast("double").alias(name)


#: Figures of a workload that are given on demand.
FIGURES = {"var_estimate": _digits, "cost_ms": r6}


def _flat(df, params=()):
    """The columns that the twins have: parameters out of the map or figures on demand, rounded means."""
    keep = [c for c in ("factor", "saving", "aer_change") if c in df.columns]
    return df.select("dataset", "method", "agg", *[FIGURES[p](p, p) if p in FIGURES else r6(F.col("param")[p], p) for p in params], F.col("run_count").cast("long").alias("run_count"), r6("mean_aer", "mean_aer"), r6("direct", "direct"), r6("associated", "associated"), *[r6(c, c) for c in keep])


def _columns(dataset: str, method: str, params: str) -> str:
    return f"'{dataset}' as dataset, '{method}' as method, agg, {params}run_count::bigint as run_count, round(aer, 6) as mean_aer, round(direct, 6) as direct, round(associated, 6) as associated"


# plain sampling ---------------------------------------------------------------------------------------------------
def _srs_sql(g: int, runs: int, share: float) -> str:
    return f"""select {_columns(f'skew{g}', 'srs', f'round(n::double, 6) as n, {float(g)}::double as skew, ')} from (with recursive {_population(f'skew{g}', ETAS[f'skew{g}'])}, {_draws(runs)},
{_plain(f'(select floor(cnt * {share}::double)::bigint from tr)')}, j as (select *, 0.0 as assoc from sp) select * from {_judged('j', 'n, ')} z) y"""


@query(" union all ".join(_srs_sql(g, 20, 0.05) for g in experiments.EVERY_SKEW))
def w03_srs_skew(spark, sf_dir):
    return _flat(experiments.w03_srs_skew(spark, sf_dir, runs=20), ("n", "skew"))


def _least_sql(g: int, runs: int) -> str:
    return f"""select {g} as skew, case when miss < last then miss + 1 end as n, round(case when miss < last then (miss + 1)::double / cnt end, 6) as share from (with recursive {_population(f'skew{g}', ETAS[f'skew{g}'])}, {_draws(runs)},
sz as (select distinct greatest(1, floor(cnt * s::double))::bigint as n from tr, (select unnest([{', '.join(map(repr, experiments.SIZES))}]) as s) t), {_plain('(select n from sz)')}, c as (select n, avg(abs(sp.avg - tr.avg) / tr.avg) as aer from sp, tr group by n)
select coalesce(max(n) filter (aer > 0.1), 0) as miss, max(n) as last, (select cnt from tr) as cnt from c) z"""


@query(" union all ".join(_least_sql(g, 20) for g in (3, 5, 7, 9)))
def w04_least_sample(spark, sf_dir):
    return experiments.w04_least_sample(spark, sf_dir, runs=20).select("skew", F.col("n").cast("long").alias("n"), r6("share", "share"))


# neighbourhood sampler --------------------------------------------------------------------------------------------
def _nb_sql(name: str, eta: float, runs: int, ks: tuple[int, ...], params: str, limit: str = "") -> str:
    before = "coalesce(sum(hit::int) over (partition by run order by draw_no rows between unbounded preceding and 1 preceding), 0) as before"
    return f"""select {_columns(name, 'neighbourhood', params)} from (with recursive {_population(name, eta)}, {_draws(runs)},
d1 as (select *, {before} from d0), dk as (select d1.*, t.k from d1 join (select unnest([{', '.join(map(str, ks))}]) as k) t on before < t.k), ad as (select coalesce(sum(cell_hits * (net_cnt - cell_hits)), 0)::double / any_value(cnt) as a from net, tr),
{_nets('dk', 'run, k', limit)} select * from {_judged('(select *, assoc as x from nb)', 'f.k, ')} z) y"""


KS, LIMITS = (2, 4, 6, 8, 10, 15, 20, 30), (200, 500)


@query(" union all ".join(_nb_sql(name, GRID[name, q], 10, KS, f"round(k::double, 6) as k, {q}::double as quantile, ") for name in ("skew3", "skew7", "sales") for q in QUANTILES))
def w05_k_eta(spark, sf_dir):
    return _flat(experiments.w05_k_eta(spark, sf_dir, runs=10, etas=GRID), ("k", "quantile"))


@query(" union all ".join(_nb_sql(f"skew{g}", GRID[f"skew{g}", 0.95], 10, (K,), "round(k::double, 6) as k, 0.95::double as quantile, ") for g in experiments.EVERY_SKEW))
def w07_skew(spark, sf_dir):
    return _flat(experiments.w07_skew(spark, sf_dir, runs=10, etas=GRID), ("k", "quantile"))


@query(" union all ".join(_nb_sql(name, ETAS[name], 10, KS, f"round(k::double, 6) as k, {float(most)}::double as limit_units, ", f"where draw_no <= (select greatest(1, floor({most * 250.0} / (250.0 * (1 + a)))) from ad)") for name in ("sales", "docs") for most in LIMITS))
def w08_bias(spark, sf_dir):
    return _flat(experiments.w08_bias(spark, sf_dir, runs=10, etas=ETAS), ("k", "limit")).withColumnRenamed("limit", "limit_units")


@query()
def w09_poststrat(spark, sf_dir):
    """The moving limit is sequential: held against a sequential brute force in the tests."""
    return experiments.w09_poststrat(spark, sf_dir, runs=5)


# sub-space sampler ------------------------------------------------------------------------------------------------
SPACES = {"sales": "n_orders", "priced": "concat_ws('|', x0, x1, x2)"}


def _space(name: str) -> str:
    return "cell" if name in SPACES else f"floor(50 * {key_sql(SEED, 'a6', 'key')})::bigint::varchar"


def _fraction_sql(name: str, runs: int, fractions: tuple[float, ...]) -> str:
    most = max(fractions)
    return f"""select {_columns(name, 'sub-space', 'round(fraction, 6) as fraction, ')} from (with recursive {_population(name, ETAS[name])}, {_sub(_space(name), ETAS[name], runs, f'r <= ceil(m * {most}::double)')},
e as (select run, fraction, sum(total) / sum(n_i) as avg, max(max_y) as max, count(*) as direct, sum(n) as assoc from t join (select unnest([{', '.join(f'{f}::double' for f in fractions)}]) as fraction) x on r <= ceil(m * fraction) group by run, fraction)
select * from {_judged('e', 'fraction, ')} z) y"""


FRACTIONS = (0.1, 0.2, 0.3, 0.4, 0.6, 0.8, 1.0)


@query(" union all ".join(_fraction_sql(name, 10, FRACTIONS) for name in ("skew1", "skew3", "sales", "priced")))
def w10_fraction(spark, sf_dir):
    return _flat(experiments.w10_fraction(spark, sf_dir, runs=10, etas=ETAS), ("fraction",))


@query(" union all ".join(_fraction_sql(f"skew{g}", 10, (0.3,)) for g in experiments.EVERY_SKEW))
def w11_subspace_skew(spark, sf_dir):
    return _flat(experiments.w11_subspace_skew(spark, sf_dir, runs=10, etas=ETAS), ("fraction",))


def _equal_sql(name: str, runs: int, targets: tuple[float, ...]) -> str:
    fractions = ", ".join(f"{i / 20}::double" for i in range(1, 21))
    one = lambda t: f"select '{name}' as dataset, c.method, {t}::double as target, w.n as direct, round(max(total), 6) as total_sample from (select method, case when coalesce(max(direct) filter (aer > {t}), 0) < max(direct) then coalesce(max(direct) filter (aer > {t}), 0) + 1 end as n from c group by method) w join c using (method) where w.n is null or c.direct <= w.n group by c.method, w.n"
    return f"""select * from (with recursive {_population(name, ETAS[name])}, {_draws(runs)}, {_plain('(select unnest(range(5, 605, 10)))')}, {_sub(_space(name), ETAS[name], runs, 'true')},
e as (select run, fraction, sum(total) / sum(n_i) as avg, count(*) as direct, sum(n) as assoc from t join (select unnest([{fractions}]) as fraction) x on r <= ceil(m * fraction) group by run, fraction),
c as (select 'srs' as method, sp.direct, avg(abs(sp.avg - tr.avg) / tr.avg) as aer, avg(sp.direct) as total from sp, tr group by sp.direct union all select 'sub-space', e.direct::double, avg(abs(e.avg - tr.avg) / tr.avg), avg(e.direct + assoc) from e, tr group by e.direct)
{' union all '.join(one(t) for t in targets)}) y"""


@query(" union all ".join(_equal_sql(name, 10, (0.02, 0.05)) for name in ("skew1", "priced")))
def w16_equal_aer(spark, sf_dir):
    return experiments.w16_equal_aer(spark, sf_dir, runs=10, etas=ETAS).select("dataset", "method", "target", "direct", r6("total_sample", "total_sample"))


# the methods at equal cost ----------------------------------------------------------------------------------------
def _compared_sql(name: str, runs: int, budget: str, params: str, where: str = "true", space: bool = True, columns=_columns, more: str = "") -> str:
    """The three methods on a population; budget is SQL over tr, more are further figures for params."""
    eta = ETAS[name]
    first = "case when row_number() over (partition by run, network order by draw_no) = 1 then net_cnt else 0 end"
    cell = "case when row_number() over (partition by run, network, cell order by draw_no) = 1 then cell_hits else 0 end"
    ranges = f"""kr as (select min(key) as lo, greatest(1, floor((max(key) - min(key) + 1) * {experiments.FRACTION}::double / any_value(spent.d)))::bigint as w from v, spent), {_sub("(select floor((key - lo) / w::double)::bigint::varchar from kr)", eta, runs, "r <= (select d from spent)")},
e as (select run, sum(total) / sum(n_i) as avg, max(max_y) as max, count(*) as direct, sum(n) as assoc from t group by run),""" if space else ""  # fmt: skip
    methods = [("neighbourhood", "(select * from nb)"), ("srs", "(select *, 0.0 as assoc from sp)")] + [("sub-space", "e")] * space
    rows = " union all ".join(f"select '{m}' as method, z.* from {_judged(f, '', more)} z" for m, f in methods)
    return f"""select {columns(name, '@', params).replace("'@' as method", 'method')}, round(max(aer) filter (method = 'srs') over (partition by agg) / nullif(aer, 0), 6) as factor from (with recursive {_population(name, eta, where)}, bu as (select {budget} as b from tr), {_draws(runs)},
d1 as (select *, {K} as k, coalesce(sum(hit::int) over (partition by run order by draw_no rows between unbounded preceding and 1 preceding), 0) as before from d0), d2 as (select * from d1 where before < {K} and draw_no <= (select b from bu)),
cu as (select run, draw_no, sum(1 + added) over (partition by run order by draw_no) as spent from (select run, draw_no, case when hit then {first} - {cell} else 0 end as added from (select d2.*, case when hit then network else '#' || key end as network, net_cnt, cell_hits from d2 left join net using (cell)) x) y),
en as (select run, max(draw_no) as ended, arg_max(spent, draw_no) as final from cu group by run),
av as (select draw_no, avg(spent) as direct from (select draw_no, spent from cu union all select i, final from en, bu, range(1, b + 1) t(i) where i > ended) x group by draw_no),
lim as (select coalesce(max(draw_no) filter (direct <= b), 1) as n from av, bu), {_nets('d2', 'run, k', 'where draw_no <= (select n from lim)')},
spent as (select greatest(1, floor(avg(direct) + 0.5))::bigint as d from nb), {_plain('(select d from spent)')}, {ranges} tr2 as (select * from tr), pe as (select {_npe(name)} as npe) select z.*, pe.npe, bu.b from ({rows}) z, pe, bu) y"""


def _npe(name: str) -> str:
    return "(select sqrt(greatest(sum(ss - s * s / c), 0)) / sqrt(sum(s * s / c) - power(sum(s), 2) / sum(c)) from (select count(*) as c, sum(y::double) as s, sum(y::double * y::double) as ss from v group by cell) q)"


def _share(of: float) -> str:
    return f"greatest(1, floor(cnt * {of}::double))::bigint"


def _three(name, budget, params=(), where="true", space=True, runs=10, more=""):
    return _compared_sql(name, runs, budget, "b::double as budget, " + "".join(f"{p}, " for p in params), where, space, more=more)


@query(" union all ".join(_three(f"skew{g}", _share(0.05), (f"{float(g)}::double as skew",)) for g in experiments.EVERY_SKEW))
def w12_three_methods(spark, sf_dir):
    return _flat(experiments.w12_three_methods(spark, sf_dir, runs=10, etas=ETAS), ("budget", "skew"))


@query(" union all ".join(_three(name, _share(of), (f"{of}::double as share",)) for name in ("sales", "docs", "priced") for of in (0.02, 0.05, 0.1)))
def w13_size_sweep(spark, sf_dir):
    return _flat(experiments.w13_size_sweep(spark, sf_dir, runs=10, etas=ETAS), ("budget", "share"))


_SPREAD = ("0.05::double as share", "printf('%.6e', variance)::double as var_estimate", f"round(direct * {experiments.DELAY_MS}, 6) as cost_ms")


@query(" union all ".join(_three(name, _share(0.05), _SPREAD, runs=100, more=", var_samp(f.@) as variance") for name in ("sales", "skew1")))
def w14_variance(spark, sf_dir):
    """Variance of the estimates of the three methods at equal cost, with their errors and projected cost."""
    return _flat(experiments.w14_variance(spark, sf_dir, runs=100, etas=ETAS), ("budget", "share", "var_estimate", "cost_ms"))


def _var_columns(dataset: str, method: str, params: str) -> str:
    return f"'{dataset}' as dataset, '{method}' as method, agg, run_count::bigint as run_count, round(rel_var, 6) as rel_variance"


@query("select dataset, method, agg, run_count, rel_variance from (" + " union all ".join(_compared_sql(name, 100, _share(0.05), "", columns=_var_columns) for name in ("sales", "skew1")) + ") z")
def variance_by_method(spark, sf_dir):
    """Variance of the estimates of the three methods at equal cost, as a share of the squared exact answer."""
    rows = experiments.w14_variance(spark, sf_dir, runs=100, etas=ETAS)
    exact = {name: experiments.measures.truth(experiments.population(spark, sf_dir, name)).first() for name in ("sales", "skew1")}
    truth = spark.createDataFrame([(n, a, float(r[a])) for n, r in exact.items() for a in ("avg", "max")], "dataset string, agg string, exact double")
    return rows.join(truth, ["dataset", "agg"]).select("dataset", "method", "agg", F.col("run_count").cast("long").alias("run_count"), r6(F.col("var_estimate") / F.col("exact") / F.col("exact"), "rel_variance"))


@query("select dataset, method, agg, mean_aer, factor from (" + " union all ".join(_three(f"skew{g}", _share(0.1), runs=20) for g in experiments.EVERY_SKEW) + ") z")
def aer_by_skew(spark, sf_dir):
    """Error of the three methods on every skew, at an equal cost of a tenth of the records at most."""
    return _flat(experiments.w12_three_methods(spark, sf_dir, runs=20, budget=0.1, etas=ETAS)).select("dataset", "method", "agg", "mean_aer", "factor")


NATURAL = ("n_lines", "wbin", "lang", "source", "langxsource")


@query(" union all ".join(_three(name, _share(0.1), ("round(npe, 6) as npe",), space=False) for name in [f"skew5.{a}" for a in ("a1", "a2", "a3", "a4", "a5", "a6")] + [f"docs.{a}" for a in NATURAL]))
def w15_proximity(spark, sf_dir):
    return _flat(experiments.w15_proximity(spark, sf_dir, runs=10, etas=ETAS), ("budget", "npe"))


SHARES = tuple(i / 10 for i in range(1, 11))


@query(" union all ".join(_three(name, _share(0.05), (f"{p}::double as selectivity",), f"{key_sql(SEED, 'sel', 'key')} < {p}::double") for name in ("skew5", "sales", "priced") for p in SHARES))
def w17_selectivity(spark, sf_dir):
    return _flat(experiments.w17_selectivity(spark, sf_dir, runs=10, etas=ETAS), ("budget", "selectivity"))


@query(_three("events", _share(0.05)))
def w18_control(spark, sf_dir):
    return _flat(experiments.w18_control(spark, sf_dir, runs=10, etas=ETAS), ("budget",))
