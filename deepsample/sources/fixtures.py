"""Test populations on the given tables, each as a DataFrame and as the same view in SQL (see FIXTURES.md)."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from deepsample.functions.draws import SEED, draw_key, global_rank, key_sql

from .hidden import HiddenSource, InputAttr
from .tables import load

SKEWS = (0, 1, 3, 5, 7, 9)
# The exponent that gives moment skewness g at 1,000, 15,000 and 150,000 rows.
EXPONENTS = {
    0: (0.2781, 0.2776, 0.2776),
    1: (0.6440, 0.6399, 0.6395),
    3: (1.3468, 1.3076, 1.3022),
    5: (1.8822, 1.7675, 1.7483),
    7: (2.3241, 2.1043, 2.0644),
    9: (2.7225, 2.3726, 2.3075),
}
#: Width of the noise of each input around the measure's rank; a6 is independent of it.
NOISE = {"a1": 0.0, "a2": 0.05, "a3": 0.15, "a4": 0.4, "a5": 0.8}
BINS = 50
SMALL = 1000


def _money(c: Column) -> Column:
    return c.cast("decimal(18,4)")


def skew(spark: SparkSession, sf_dir: str, g: int, small: bool = False) -> DataFrame:
    """key, y, a1..a6, sel: moment skewness g, inputs from perfectly aligned (a1) to independent (a6)."""
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_totalprice"]).withColumnRenamed("o_orderkey", "key")
    if small:
        orders = orders.orderBy(draw_key(SEED, "small", "key"), "key").limit(SMALL)
    ranked = global_rank(orders, F.col("o_totalprice"), ["key"], "pos").crossJoin(F.broadcast(orders.agg(F.count(F.lit(1)).alias("n"))))
    u = (F.col("pos") - F.lit(0.5)) / F.col("n")
    low, mid, high = EXPONENTS[g]
    power = F.when(F.col("n") < 4000, low).when(F.col("n") < 50_000, mid).otherwise(high)
    rows = ranked.select("key", u.alias("u"), power.alias("c"))
    around = lambda a, w: F.floor(BINS * F.least(F.lit(0.999999), F.greatest(F.lit(0.0), F.col("u") + w * (draw_key(SEED, a, "key") - 0.5)))).cast("long").alias(a)
    return rows.select(
        "key",
        _money(F.round(100 * F.pow(-F.ln(1 - F.col("u")), F.col("c")), 4)).alias("y"),
        *[around(a, w) for a, w in NOISE.items()],
        F.floor(BINS * draw_key(SEED, "a6", "key")).cast("long").alias("a6"),
        draw_key(SEED, "sel", "key").alias("sel"),
    )


def skew_sql(g: int, small: bool = False) -> str:
    low, mid, high = EXPONENTS[g]
    base = f"(select * from orders order by {key_sql(SEED, 'small', 'o_orderkey')}, o_orderkey limit {SMALL})" if small else "orders"
    around = ", ".join(f"floor({BINS} * least(0.999999::double, greatest(0::double, u + {w}::double * ({key_sql(SEED, a, 'key')} - 0.5))))::bigint as {a}" for a, w in NOISE.items())
    return f"""(select key, round(100 * power(-ln(1 - u), c), 4)::decimal(18,4) as y, {around},
      floor({BINS} * {key_sql(SEED, 'a6', 'key')})::bigint as a6, {key_sql(SEED, 'sel', 'key')} as sel
    from (select key, u, (case when n < 4000 then {low} when n < 50000 then {mid} else {high} end)::double as c
          from (select o_orderkey as key, (row_number() over (order by o_totalprice, o_orderkey) - 0.5)::double / count(*) over () as u, count(*) over () as n from {base}) r0) r1)"""


def sales(spark: SparkSession, sf_dir: str, power: int = 6) -> DataFrame:
    """Customers with n_orders as input and a power of their turnover as measure: heavy skew, close proximity."""
    orders = load(spark, sf_dir, "orders", ["o_custkey", "o_totalprice"]).where("o_custkey is not null")
    grouped = orders.groupBy(F.col("o_custkey").alias("key")).agg(F.count(F.lit(1)).alias("n_orders"), F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("double").alias("total"))
    return grouped.select("key", "n_orders", _money(F.round(F.pow(F.col("total") / 1e6, F.lit(float(power))), 4)).alias("y"))


def sales_sql(power: int = 6) -> str:
    return f"(select o_custkey as key, count(*) as n_orders, round(power(sum(o_totalprice::decimal(18,2))::double / 1e6, {power}), 4)::decimal(18,4) as y from orders where o_custkey is not null group by o_custkey)"


def docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with their length as measure, line count and half-octave word bin as inputs."""
    d = load(spark, sf_dir, "documents", ["doc_id", "text", "lang", "source", "n_chars"])
    words = F.size(F.split("text", " "))
    return d.select(F.col("doc_id").alias("key"), _money(F.col("n_chars")).alias("y"), F.size(F.split("text", "\n")).cast("long").alias("n_lines"), F.floor(2 * F.log2(words)).cast("long").alias("wbin"), "lang", "source")


DOCS_SQL = "(select doc_id as key, n_chars::decimal(18,4) as y, len(string_split(text, chr(10)))::bigint as n_lines, floor(2 * log2(len(string_split(text, ' '))))::bigint as wbin, lang, source from documents)"


def priced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders priced by age: small skew, year, priority (with known categories) and status as inputs."""
    o = load(spark, sf_dir, "orders", ["o_orderkey", "o_orderdate", "o_totalprice", "o_orderpriority", "o_orderstatus"])
    year = F.year("o_orderdate")
    return o.select(
        F.col("o_orderkey").alias("key"),
        # Rounded half up by floor: many prices lie exactly between two, and engines' round() differ there.
        _money(F.floor(F.pow(F.lit(0.75), (2001 - year).cast("double")) * (20000 + F.col("o_totalprice") / 20) * 10000 + 0.5) / 10000.0).alias("y"),
        year.cast("long").alias("year"),
        F.col("o_orderpriority").alias("priority"),
        F.col("o_orderstatus").alias("status"),
    )


PRICED_SQL = "(select o_orderkey as key, (floor(power(0.75::double, (2001 - year(o_orderdate))::double) * (20000 + o_totalprice / 20) * 10000 + 0.5) / 10000.0::double)::decimal(18,4) as y, year(o_orderdate)::bigint as year, o_orderpriority as priority, o_orderstatus as status from orders)"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with inputs that do not tell the value: the control without proximity."""
    e = load(spark, sf_dir, "events", ["event_id", "ts", "event_type", "value", "props"])
    return e.select(F.col("event_id").alias("key"), _money(F.col("value")).alias("y"), "event_type", F.hour("ts").cast("long").alias("hour"), F.dayofmonth("ts").cast("long").alias("day"), F.get_json_object("props", "$.k").cast("long").alias("k"))


EVENTS_SQL = "(select event_id as key, value::decimal(18,4) as y, event_type, hour(ts)::bigint as hour, day(ts)::bigint as day, try_cast(json_extract_string(props, '$.k') as bigint) as k from events)"


def fares(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order prices by nation and year: a star join whose dimensions are fixed lists of nations and regions."""
    o = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_totalprice"])
    c = load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"])
    n = load(spark, sf_dir, "nation", ["n_nationkey", "n_name", "n_regionkey"])
    r = load(spark, sf_dir, "region", ["r_regionkey", "r_name"])
    dims = n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"])  # at most the world's nations
    return (
        o.join(c, o["o_custkey"] == c["c_custkey"])
        .join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey"))
        .select(F.col("o_orderkey").alias("key"), _money(F.col("o_totalprice")).alias("y"), F.col("n_name").alias("nation"), F.col("r_name").alias("region"), F.year("o_orderdate").cast("long").alias("year"))
    )


FARES_SQL = "(select o_orderkey as key, o_totalprice::decimal(18,4) as y, n_name as nation, r_name as region, year(o_orderdate)::bigint as year from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey)"


def accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Account balances, negative ones too: for lower limits."""
    c = load(spark, sf_dir, "customer", ["c_custkey", "c_acctbal", "c_nationkey", "c_mktsegment"])
    return c.select(F.col("c_custkey").alias("key"), _money(F.col("c_acctbal")).alias("y"), F.col("c_nationkey").cast("long").alias("nation"), F.col("c_mktsegment").alias("segment"))


ACCOUNTS_SQL = "(select c_custkey as key, c_acctbal::decimal(18,4) as y, c_nationkey::bigint as nation, c_mktsegment as segment from customer)"


def steps10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The worked example's records: ten steps of the orders' prices in a row, each with its dearest order."""
    step = F.least(F.lit(10), 1 + F.floor(F.col("y").cast("double") / 4500)).cast("long")
    return priced(spark, sf_dir).groupBy(step.alias("key")).agg(F.max("y").alias("y")).withColumn("pos", F.col("key"))


STEPS10_SQL = f"(select least(10, 1 + floor(y::double / 4500))::bigint as key, max(y) as y, least(10, 1 + floor(y::double / 4500))::bigint as pos from {PRICED_SQL} o group by 1)"

PRIORITY_LEVELS = {"1-URGENT": "high", "2-HIGH": "high", "3-MEDIUM": "medium", "4-NOT SPECIFIED": "medium", "5-LOW": "low"}


def numeric(*names: str, unit: float = 1) -> tuple[InputAttr, ...]:
    return tuple(InputAttr(n, unit=unit) for n in names)


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def skew_source(spark: SparkSession, sf_dir: str, g: int, inputs: tuple[str, ...] = ("a1",), small: bool = False, extra: tuple[str, ...] = ()) -> HiddenSource:
    return HiddenSource(skew(spark, sf_dir, g, small), numeric(*inputs), extra=extra)
