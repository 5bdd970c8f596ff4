"""Queries of the operators around the methods: scans, joins, aggregates, windows and reports."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deepsample.functions import measures
from deepsample.functions.draws import SEED, draw_key, key_sql, srs
from deepsample.operators import joins
from deepsample.plans import api
from deepsample.sources import fixtures as fx
from deepsample.sources.hidden import HiddenSource, InputAttr
from deepsample.sources.pages import parse_pages
from deepsample.sources.tables import load
from deepsample.streaming import windows

from .registry import query, r6
from .samplers import ETA, S5


@query(
    r"""select page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) as path, regexp_extract(html, '<html lang="([^"]*)"', 1) as lang, regexp_extract(html, '<title>(.*?)</title>', 1, 's') as title,
len(regexp_extract_all(html, '<a ')) as n_links, len(regexp_extract_all(html, '<p>')) as n_paragraphs, length(html) as html_chars,
length(trim(regexp_replace(regexp_replace(regexp_replace(html, '<(script|style)[^>]*>.*?</(script|style)>', ' ', 'gs'), '<[^>]*>', ' ', 'gs'), '[ \t\r\n]+', ' ', 'g'), ' ')) as text_chars from (select page_id, url, coalesce(html, '') as html from pages) p"""
)
def pages_parsed(spark, sf_dir):
    return parse_pages(load(spark, sf_dir, "pages"))


@query("select try_cast(json_extract_string(props, '$.k') as bigint) as k, count(*) as cnt, round(sum(value::decimal(18,4))::double / count(*), 6) as avg_value, max(value) as max_value from events group by 1")
def props_json(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["props", "value"])
    parsed = F.from_json("props", "k bigint")
    return e.groupBy(parsed["k"].alias("k")).agg(F.count(F.lit(1)).alias("cnt"), r6(F.sum(F.col("value").cast("decimal(18,4)")).cast("double") / F.count(F.lit(1)), "avg_value"), F.max("value").alias("max_value"))


@query("select event_type, hour(ts)::bigint as hour, grouping(event_type)::int as all_types, grouping(hour(ts))::int as all_hours, count(*) as cnt, max(value) as max_value from events group by grouping sets ((event_type, hour(ts)), (event_type), ())")
def grouping_report(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_type", "ts", "value"]).withColumn("hour", F.hour("ts").cast("long"))
    sets = e.groupingSets([["event_type", "hour"], ["event_type"], []], "event_type", "hour")
    return sets.agg(F.grouping("event_type").cast("int").alias("all_types"), F.grouping("hour").cast("int").alias("all_hours"), F.count(F.lit(1)).alias("cnt"), F.max("value").alias("max_value")).select("event_type", "hour", "all_types", "all_hours", "cnt", "max_value")


@query("with p as (select event_id, user_id, ts from events where event_type = 'purchase'), c as (select user_id, ts, value from events where event_type = 'click') select p.event_id, p.user_id, c.value as last_click from p asof left join c on p.user_id = c.user_id and p.ts >= c.ts")
def asof_cell_stats(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type", "value"])
    p = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    c = e.where("event_type = 'click'").select("user_id", "ts", F.col("value").alias("last_click"))
    return joins.asof_join(p, c, "ts", ["user_id"], ["last_click"]).select("event_id", "user_id", "last_click")


@query("with s as (select event_id as span, epoch(ts) as b, epoch(ts) + 7200 as e, user_id from events where event_type = 'error') select s.span, count(*) as inside, max(x.value) as max_value from s join events x on x.user_id = s.user_id and epoch(x.ts) >= s.b and epoch(x.ts) < s.e group by s.span")
def interval_hits(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type", "value"]).withColumn("at", F.unix_micros(F.col("ts").cast("timestamp")) / 1e6)
    spans = e.where("event_type = 'error'").select(F.col("event_id").alias("span"), "user_id", F.col("at").alias("b"), (F.col("at") + 7200).alias("e"))
    hit = joins.interval_join(e.select("user_id", "at", "value"), spans, "at", "b", "e", 7200.0, ["user_id"])
    return hit.groupBy("span").agg(F.count(F.lit(1)).alias("inside"), F.max("value").alias("max_value"))


_DAY = "(epoch(o_orderdate) / 86400)"


@query(f"select a.o_orderkey as a, b.o_orderkey as b from orders a join orders b on a.o_custkey = b.o_custkey and a.o_orderkey < b.o_orderkey and abs({_DAY.replace('o_orderdate', 'a.o_orderdate')} - {_DAY.replace('o_orderdate', 'b.o_orderdate')}) <= 10")
def range_join_orders(spark, sf_dir):
    """Orders of one customer within ten days of each other."""
    o = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate"]).select(F.col("o_custkey").alias("c"), "o_orderkey", F.unix_date(F.to_date("o_orderdate")).cast("double").alias("d"))
    a, b = o.select("c", F.col("o_orderkey").alias("a"), F.col("d").alias("da")), o.select("c", F.col("o_orderkey").alias("b"), F.col("d").alias("db"))
    return joins.range_join(a, b, "da", "db", 10.0, ["c"]).where("a < b").select("a", "b")


@query("select 'labelled' as kind, count(*) as cnt, sum(n_chars)::bigint as chars from documents d where exists (select 1 from labels l where l.doc_id = d.doc_id) union all select 'unlabelled', count(*), sum(n_chars)::bigint from documents d where not exists (select 1 from labels l where l.doc_id = d.doc_id)")
def semi_anti_overlap(spark, sf_dir):
    d, lab = load(spark, sf_dir, "documents", ["doc_id", "n_chars"]), load(spark, sf_dir, "labels", ["doc_id"])
    kinds = (("labelled", "left_semi"), ("unlabelled", "left_anti"))
    return fx.union_all([d.join(lab, "doc_id", how).agg(F.lit(k).alias("kind"), F.count(F.lit(1)).alias("cnt"), F.sum("n_chars").alias("chars")) for k, how in kinds])


def _first(n: int, seed: int) -> str:
    return f"(select key from (select key, {key_sql(seed, 'srs', 'key')} as u from {S5} v) t order by u, key limit {n})"


@query(f"with a as {_first(3000, 42)}, b as {_first(3000, 43)} select 'intersect' as op, count(*) as cnt from (select * from a intersect select * from b) t union all select 'except', count(*) from (select * from a except select * from b) t union all select 'union', count(*) from (select * from a union select * from b) t union all select 'union_all', count(*) from (select * from a union all select * from b) t")
def set_ops_overlap(spark, sf_dir):
    frame = fx.skew_source(spark, sf_dir, 5).frame()
    a, b = (srs(frame, 3000, s).select("key") for s in (42, 43))
    sets = {"intersect": a.intersect(b), "except": a.exceptAll(b).distinct(), "union": a.union(b).distinct(), "union_all": a.unionByName(b)}
    return fx.union_all([x.agg(F.lit(k).alias("op"), F.count(F.lit(1)).alias("cnt")) for k, x in sets.items()])


@query("select event_id, rank() over w as rnk, dense_rank() over w as dense, row_number() over (partition by user_id order by value desc, event_id) as rn, round(percent_rank() over w, 6) as pct, ntile(4) over (partition by user_id order by value desc, event_id) as quarter, lag(value) over (partition by user_id order by ts, event_id) as prev_value, first_value(value) over (partition by user_id order by ts, event_id) as first_value, round(avg(value) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 6) as moving from events window w as (partition by user_id order by value desc)")
def ranking_report(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_id", "user_id", "ts", "value"])
    by = Window.partitionBy("user_id")
    v, vi, t = by.orderBy(F.desc("value")), by.orderBy(F.desc("value"), "event_id"), by.orderBy("ts", "event_id")
    return e.select(
        "event_id", F.rank().over(v).cast("long").alias("rnk"), F.dense_rank().over(v).cast("long").alias("dense"), F.row_number().over(vi).cast("long").alias("rn"), r6(F.percent_rank().over(v), "pct"), F.ntile(4).over(vi).cast("long").alias("quarter"),
        F.lag("value").over(t).alias("prev_value"), F.first("value").over(t).alias("first_value"), r6(F.avg("value").over(t.rowsBetween(-2, 0)), "moving"),
    )


@query("select event_type, event_id, value, rn::int as rn from (select *, row_number() over (partition by event_type order by value desc, event_id) as rn from events) t where rn <= 5")
def topk_per_group(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_type", "event_id", "value"])
    return e.withColumn("rn", F.row_number().over(Window.partitionBy("event_type").orderBy(F.desc("value"), "event_id"))).where("rn <= 5")


@query("select label, count(*) as cnt, round(avg(n), 4) as avg_norm, round(max(n), 4) as max_norm from (select label, sqrt(list_sum(list_transform(embedding, lambda x: x::double * x::double))) as n from embeddings) t group by label")
def vector_norms(spark, sf_dir):
    e = load(spark, sf_dir, "embeddings", ["label", "embedding"])
    norm = F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")))
    return e.select("label", norm.alias("n")).groupBy("label").agg(F.count(F.lit(1)).alias("cnt"), F.round(F.avg("n"), 4).alias("avg_norm"), F.round(F.max("n"), 4).alias("max_norm"))


@query("select event_type, round(quantile_cont(value, 0.5), 6) as median, round(quantile_cont(value, 0.95), 6) as q95, round(skewness_pop, 6) as skew, round(stddev_samp(value), 6) as sd from (select *, avg(power(value - m, 3)) over (partition by event_type) / power(var_pop(value) over (partition by event_type), 1.5) as skewness_pop from (select event_type, value, avg(value) over (partition by event_type) as m from events) t) t group by event_type, skewness_pop")
def quantile_report(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_type", "value"])
    return e.groupBy("event_type").agg(r6(F.percentile("value", 0.5), "median"), r6(F.percentile("value", 0.95), "q95"), r6(F.skewness("value"), "skew"), r6(F.stddev_samp("value"), "sd"))


@query("select event_type, count(distinct user_id) as users, count(distinct (user_id, hour(ts))) as user_hours from events group by event_type")
def distinct_report(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_type", "user_id", "ts"])
    return e.groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct("user_id", F.hour("ts")).alias("user_hours"))


@query()
def sketch_report(spark, sf_dir):
    """Approximate distinct counts and quantiles; the tests hold them to their error bounds."""
    e = load(spark, sf_dir, "events", ["event_type", "user_id", "value"])
    return e.groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("users_hll"), F.percentile_approx("value", 0.95, 1000).alias("q95"), F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("value"), F.lit(0.95)).alias("q95_kll"))


@query("select * from (pivot (select event_type, hour(ts)::bigint as hour from events) on event_type in ('click', 'error', 'purchase', 'view') using count(*) group by hour) t")
def pivot_report(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_type", "ts"])
    return e.groupBy(F.hour("ts").cast("long").alias("hour")).pivot("event_type", ["click", "error", "purchase", "view"]).agg(F.count(F.lit(1))).na.fill(0)


@query("select o_orderpriority as priority, count(*) as cnt, arg_max(o_orderkey, o_totalprice) as top_order, arg_min(o_orderkey, o_totalprice) as low_order, count(*) filter (o_orderstatus = 'F') as finished, count(distinct date_trunc('month', o_orderdate)) as months, max(datediff('day', timestamp '1995-01-01', o_orderdate))::int as last_day from orders where o_orderstatus in ('F', 'O') and o_totalprice between 1000 and 400000 and o_orderpriority like '%-%' group by 1")
def filter_report(spark, sf_dir):
    """Filters that reach the scan, extremes by argument, dates."""
    o = load(spark, sf_dir, "orders", ["o_orderkey", "o_totalprice", "o_orderpriority", "o_orderstatus", "o_orderdate"])
    kept = o.where(F.col("o_orderstatus").isin("F", "O") & F.col("o_totalprice").between(1000, 400000) & F.col("o_orderpriority").like("%-%"))
    return kept.groupBy(F.col("o_orderpriority").alias("priority")).agg(F.count(F.lit(1)).alias("cnt"), F.max_by("o_orderkey", "o_totalprice").alias("top_order"), F.min_by("o_orderkey", "o_totalprice").alias("low_order"), F.count_if(F.col("o_orderstatus") == "F").alias("finished"), F.count_distinct(F.date_trunc("month", "o_orderdate")).alias("months"), F.max(F.datediff("o_orderdate", F.lit("1995-01-01"))).alias("last_day"))


@query("select c_mktsegment as segment, year(o_orderdate)::bigint as year, count(*) as n_lines, sum((l_extendedprice * (1 - l_discount))::decimal(18,4))::double as revenue from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey where l_returnflag = 'R' group by all")
def revenue_join(spark, sf_dir):
    line = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_extendedprice", "l_discount", "l_returnflag"]).where("l_returnflag = 'R'")
    o, c = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate"]), load(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"])
    joined = line.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    return joined.groupBy(F.col("c_mktsegment").alias("segment"), F.year("o_orderdate").cast("long").alias("year")).agg(F.count(F.lit(1)).alias("n_lines"), F.sum((F.col("l_extendedprice") * (1 - F.col("l_discount"))).cast("decimal(18,4)")).cast("double").alias("revenue"))


@query("select l.l_orderkey % 97 as k, count(*) as cnt, sum(o.o_totalprice::decimal(18,2))::double as total from lineitem l join orders o on l.l_orderkey = o.o_orderkey group by 1")
def salted_join_report(spark, sf_dir):
    line, o = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber"]), load(spark, sf_dir, "orders", ["o_orderkey", "o_totalprice"])
    joined = joins.salted_join(line, o.withColumnRenamed("o_orderkey", "l_orderkey"), ["l_orderkey"], 8)
    return joined.groupBy((F.col("l_orderkey") % 97).alias("k")).agg(F.count(F.lit(1)).alias("cnt"), F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("double").alias("total"))


@query("select n_name as nation, count(c_custkey) as customers, coalesce(max(c_acctbal), 0) as top_balance from nation left join customer on c_nationkey = n_nationkey and c_acctbal > 9900 group by n_name")
def outer_join_report(spark, sf_dir):
    n, c = load(spark, sf_dir, "nation", ["n_nationkey", "n_name"]), load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey", "c_acctbal"]).where("c_acctbal > 9900")
    return n.join(c, F.col("c_nationkey") == F.col("n_nationkey"), "left").groupBy(F.col("n_name").alias("nation")).agg(F.count("c_custkey").alias("customers"), F.coalesce(F.max("c_acctbal"), F.lit(0.0)).alias("top_balance"))


def _windows(sql_window: str) -> str:
    return f"select {sql_window} as window_start, event_type, count(*) as cnt, round(sum(value::decimal(18,4))::double / count(*), 6) as avg_value, max(value) as max_value, min(value) as min_value, count(*) filter (value > 150) as hits from events group by all"


@query(_windows("time_bucket(interval '1 hour', ts)"))
def event_windows(spark, sf_dir):
    w = windows.window_estimates(load(spark, sf_dir, "events"))
    return w.select("window_start", "event_type", "cnt", r6("avg_value", "avg_value"), "max_value", "min_value", "hits")


@query("with e as (select *, ts - lag(ts) over (partition by event_type order by ts) > interval '20 minutes' as gap from events), s as (select *, sum(coalesce(gap, true)::int) over (partition by event_type order by ts rows unbounded preceding) as s from e) select min(ts) as window_start, event_type, count(*) as cnt, max(value) as max_value from s group by event_type, s")
def event_sessions(spark, sf_dir):
    w = windows.window_estimates(load(spark, sf_dir, "events"), gap="20 minutes")
    return w.select("window_start", "event_type", "cnt", "max_value")


@query("select user_id as user_a, event_id as id_a, b.id_b from events a join (select user_id as u, event_id as id_b, ts as tb from events where event_type = 'purchase') b on a.user_id = b.u and b.tb > a.ts and b.tb <= a.ts + interval '1 hour' where event_type = 'click'")
def click_purchases(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type"])
    return windows.follow_ups(e.where("event_type = 'click'"), e.where("event_type = 'purchase'")).select("user_a", "id_a", "id_b")


@query(f"select lang, source, count(*) as cnt, max(upper(substr(source, 1, 3)) || substr(text, 1, 8)) as head, sum(len(string_split(text, ' ')))::bigint as words, count(*) filter (regexp_matches(text, '[0-9]')) as with_digits, max({key_sql(SEED, 'x', 'doc_id')}) as top_key from documents group by all")
def text_report(spark, sf_dir):
    d = load(spark, sf_dir, "documents", ["doc_id", "text", "lang", "source"])
    return d.groupBy("lang", "source").agg(F.count(F.lit(1)).alias("cnt"), F.max(F.concat(F.upper(F.substring("source", 1, 3)), F.substring("text", 1, 8))).alias("head"), F.sum(F.size(F.split("text", " "))).alias("words"), F.count_if(F.col("text").rlike("[0-9]")).alias("with_digits"), F.max(draw_key(SEED, "x", "doc_id")).alias("top_key"))


@query()
def api_estimates(spark, sf_dir):
    """The query builder over the three methods."""
    s = fx.skew_source(spark, sf_dir, 5, ("a2",))
    q = api.approx(s).agg("avg", "max", "sum")
    return fx.union_all([q.method(m).run() for m in (api.Srs(200), api.Neighborhood(eta=ETA["skew5"]), api.SubSpace(eta=ETA["skew5"]))])


@query()
def api_sql(spark, sf_dir):
    """SQL text answered approximately, by groups."""
    s = HiddenSource(fx.priced(spark, sf_dir), (InputAttr("year"), InputAttr("status", "categorical")), extra=("priority",))
    return api.approx_sql("select priority, avg(y) from t where year >= 1996 group by priority", s, api.SubSpace(fraction=1.0, eta=ETA["priced"]))


@query(f"select round((avg(y) filter (sel < 0.5) * (count(*) filter (sel < 0.5)) + avg(y) filter (sel >= 0.5) * (count(*) filter (sel >= 0.5))) / count(*), 6) as estimate from (select y::double as y, sel from {S5} v) t")
def combined_sources(spark, sf_dir):
    """Two sources of one domain, weighted by size."""
    from deepsample.operators.estimators import combine

    s = fx.skew(spark, sf_dir, 5)
    parts = fx.union_all([measures.truth(HiddenSource(s.where(p), fx.numeric("a1"))).select(F.col("avg").alias("estimate"), F.col("cnt").alias("size")) for p in ("sel < 0.5", "sel >= 0.5")])
    return combine(parts).select(r6("estimate", "estimate"))


@query("select 'whole' as sample, count(*) as cnt from orders union all select 'by_status', count(*) from orders where o_orderstatus = 'F' union all select 'percent', count(*) from orders union all select 'rows', least(10, count(*)) from orders")
def sampling_report(spark, sf_dir):
    """Spark's own sampling: shares of all rows, shares by key, and TABLESAMPLE (shares between 0 and 1 are held to their bounds in the tests)."""
    o = load(spark, sf_dir, "orders", ["o_orderkey", "o_orderstatus"])
    o.createOrReplaceTempView("sampled_orders")
    samples = {"whole": o.sample(1.0, SEED), "by_status": o.sampleBy("o_orderstatus", {"F": 1.0, "O": 0.0, "P": 0.0}, SEED), "percent": spark.sql("select * from sampled_orders tablesample (100 percent)"), "rows": spark.sql("select * from sampled_orders tablesample (10 rows)")}
    return fx.union_all([x.agg(F.lit(k).alias("sample"), F.count(F.lit(1)).alias("cnt")) for k, x in samples.items()])


_TOTALS = "select event_type, min(value) as lowest, max(value) as highest, round(sum(value::decimal(18,4))::double / count(*), 6) as mean from events group by event_type"


@query(f"select event_type, measure, value from (unpivot ({_TOTALS}) on lowest, highest, mean into name measure value value) u")
def unpivot_report(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_type", "value"]).groupBy("event_type")
    wide = e.agg(F.min("value").alias("lowest"), F.max("value").alias("highest"), r6(F.sum(F.col("value").cast("decimal(18,4)")).cast("double") / F.count(F.lit(1)), "mean"))
    return wide.unpivot("event_type", ["lowest", "highest", "mean"], "measure", "value")


@query("select event_id, count(*) over w as recent, max(value) over w as top from events window w as (partition by user_id order by epoch(ts) range between 3600 preceding and current row)")
def range_frame_report(spark, sf_dir):
    """Frames by value: what the user did in the hour before."""
    e = load(spark, sf_dir, "events", ["event_id", "user_id", "ts", "value"]).withColumn("at", F.unix_micros(F.col("ts").cast("timestamp")) / 1e6)
    w = Window.partitionBy("user_id").orderBy("at").rangeBetween(-3600, 0)
    return e.select("event_id", F.count(F.lit(1)).over(w).alias("recent"), F.max("value").over(w).alias("top"))


@query(f"select key, y::double as y from (select key, y, {key_sql(SEED, 'srs', 'key')} as u from {S5} v) t order by u, key limit 20 offset 30")
def draw_page(spark, sf_dir):
    """A page of the draw order, by offset."""
    frame = fx.skew_source(spark, sf_dir, 5).frame().withColumn("u", draw_key(SEED, "srs", "key"))
    return frame.orderBy("u", "key").offset(30).limit(20).select("key", F.col("y").cast("double").alias("y"))


@query("select a.s is null as missing, count(*) as cnt, count(*) filter (a.s is not distinct from a.t) as same, sum(n)::bigint as matched from (select nullif(o_orderstatus, 'F') as s, nullif(o_orderstatus, 'O') as t from orders) a left join (select nullif(o_orderstatus, 'F') as r, count(*) as n from orders group by 1) b on a.s is not distinct from b.r group by 1")
def null_safe_report(spark, sf_dir):
    """Missing values: tests, null-safe equality, and a null-safe join."""
    status = F.col("o_orderstatus")
    o = load(spark, sf_dir, "orders", ["o_orderstatus"]).select(F.nullif(status, F.lit("F")).alias("s"), F.nullif(status, F.lit("O")).alias("t"))
    counts = o.groupBy(F.col("s").alias("r")).agg(F.count(F.lit(1)).alias("n"))
    joined = o.join(counts, F.col("s").eqNullSafe(F.col("r")), "left")
    return joined.groupBy(F.col("s").isNull().alias("missing")).agg(F.count(F.lit(1)).alias("cnt"), F.count_if(F.col("s").eqNullSafe(F.col("t"))).alias("same"), F.sum("n").alias("matched"))


@query("select 'intersect_all' as op, count(*) as cnt from (select event_type from events where value > 100 intersect all select event_type from events where user_id % 2 = 0) t union all select 'except_all', count(*) from (select event_type from events where value > 100 except all select event_type from events where user_id % 2 = 0) t")
def bag_ops_report(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_type", "value", "user_id"])
    a, b = e.where("value > 100").select("event_type"), e.where("user_id % 2 = 0").select("event_type")
    return fx.union_all([x.agg(F.lit(k).alias("op"), F.count(F.lit(1)).alias("cnt")) for k, x in (("intersect_all", a.intersectAll(b)), ("except_all", a.exceptAll(b)))])


@query("select (case when o_totalprice < 0 then 0 when o_totalprice >= 500000 then 11 else floor(o_totalprice / 50000) + 1 end)::bigint as bucket, count(*) as cnt from orders group by 1")
def histogram_report(spark, sf_dir):
    o = load(spark, sf_dir, "orders", ["o_totalprice"])
    return o.groupBy(F.width_bucket("o_totalprice", F.lit(0.0), F.lit(500000.0), F.lit(10)).cast("long").alias("bucket")).agg(F.count(F.lit(1)).alias("cnt"))


_HINTS = ("broadcast", "merge", "shuffle_hash", "shuffle_replicate_nl")


@query(" union all ".join(f"select '{h}' as hint, n_regionkey as region, count(*) as cnt, max(c_acctbal) as top from customer join nation on c_nationkey = n_nationkey group by n_regionkey" for h in _HINTS))
def join_hints_report(spark, sf_dir):
    """One join under every strategy; the plans are checked in the tests."""
    c, n = load(spark, sf_dir, "customer", ["c_nationkey", "c_acctbal"]), load(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"])
    joined = lambda h: c.join(n.hint(h), F.col("c_nationkey") == F.col("n_nationkey"))  # noqa: E731  # 25 nations
    return fx.union_all([joined(h).groupBy(F.col("n_regionkey").alias("region")).agg(F.count(F.lit(1)).alias("cnt"), F.max("c_acctbal").alias("top")).withColumn("hint", F.lit(h)) for h in _HINTS])


@query("select array_to_string(list_sort(json_keys(props)), ',') as keys, 'STRUCT<k: BIGINT>' as kind, count(*) as cnt from events group by 1")
def props_shape(spark, sf_dir):
    """Keys and the inferred type of JSON properties."""
    e = load(spark, sf_dir, "events", ["props"])
    parsed = F.from_json("props", "map<string,string>")
    kind = F.schema_of_json(F.lit('{"k": 1}'))
    return e.groupBy(F.array_join(F.array_sort(F.map_keys(parsed)), ",").alias("keys"), kind.alias("kind")).agg(F.count(F.lit(1)).alias("cnt"))
