"""The query builder and the SQL entry.

    approx(source).agg("avg").where("a1 < 25").method(Neighborhood(k=8, eta=Quantile(0.95))).limit_ms(50_000).run()
    approx_sql("select avg(y) from t where a1 < 25 group by lang", source, SubSpace())
"""

from __future__ import annotations

import re
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deepsample.functions import measures
from deepsample.functions.draws import SEED, draw_key, srs
from deepsample.operators import drilldown, estimators, neighborhood, subspace
from deepsample.operators.neighborhood import Adaptive, Quantile
from deepsample.sources.hidden import HiddenSource, InputAttr

from .lineage import cut

SCHEMA = ["method", "agg", "estimate", "n_initial", "l_hits", "stop_rule", "direct", "associated", "queries", "cost_ms", "quantile_bound"]


@dataclass(frozen=True)
class Srs:
    """Plain sampling; mode "walks" draws through the form."""

    n: int = 100
    mode: str = "ideal"


@dataclass(frozen=True)
class Neighborhood:
    k: int | None = 8
    n: int | None = None
    eta: float | Quantile = Quantile(0.95)
    policy: Adaptive | None = None
    stratum_rule: str = "global"
    side: str = "upper"


@dataclass(frozen=True)
class SubSpace:
    fraction: float = 0.3
    m: int | None = None
    n1: int = 5
    n2: int = 5
    eta: float | Quantile = Quantile(0.95)
    width: int = 1
    attrs: tuple[str, ...] | None = None
    side: str = "upper"


#: Named settings from cheap to careful.
PRESETS = {
    "coarse": (Neighborhood(k=4, eta=Quantile(0.9)), SubSpace(fraction=0.1)),
    "default": (Neighborhood(), SubSpace()),
    "fine": (Neighborhood(k=15), SubSpace(fraction=0.6, n1=10, n2=10)),
}


@dataclass(frozen=True)
class Approx:
    source: HiddenSource
    aggs: tuple[str, ...] = ("avg",)
    how: object = SubSpace()
    limit: float | None = None
    delay_ms: float = 250.0
    seed: int = SEED
    size: float | None = None
    groups: tuple[str, ...] = ()

    def agg(self, *aggs: str) -> Approx:
        unknown = set(aggs) - {"avg", "max", "min", "sum"}
        if unknown:
            raise ValueError(f"only avg, max, min and sum can be estimated, not {sorted(unknown)}")
        return replace(self, aggs=aggs)

    def where(self, predicate, mode: str = "pushed") -> Approx:
        return replace(self, source=self.source.where(predicate, mode))

    def method(self, how) -> Approx:
        return replace(self, how=how)

    def limit_ms(self, limit: float, delay_ms: float = 250.0) -> Approx:
        return replace(self, limit=limit, delay_ms=delay_ms)

    def with_size(self, size: float) -> Approx:
        """The size of the source, if known; SUM estimates it otherwise."""
        return replace(self, size=size)

    def group_by(self, *columns: str) -> Approx:
        """One estimate for each value of columns (columns of the source's table): each group is a source of its own in one plan."""
        return replace(self, groups=columns)

    def run(self) -> DataFrame:
        """One row an aggregate (and group)."""
        if self.groups:
            return self._grouped()
        sampled, avg, spent, seen, size = getattr(self, "_" + type(self.how).__name__.lower())()
        name = type(self.how).__name__.lower()
        rows = None
        for agg in self.aggs:
            if agg == "sum":
                known = self.source.df.sparkSession.createDataFrame([(float(self.size),)], "size double") if self.size is not None else size
                est = estimators.est_sum(avg, known)
            else:
                est = {"avg": avg, "max": estimators.est_max(sampled, column=seen[0]), "min": estimators.est_min(sampled, column=seen[1])}[agg]
            bound = estimators.extreme_quantile(sampled.select(F.col(seen[0] if agg == "max" else seen[1]).alias("y")), agg).select("quantile_bound") if agg in ("max", "min") else None
            row = est.crossJoin(F.broadcast(spent))  # one row each
            row = row.crossJoin(F.broadcast(bound)) if bound is not None else row.withColumn("quantile_bound", F.lit(None).cast("double"))
            row = row.withColumn("method", F.lit(name)).select(*SCHEMA)
            rows = row if rows is None else rows.unionByName(row)
        return rows

    def explain_costs(self) -> DataFrame:
        """The plan is printed, the costs of the run returned."""
        out = self.run()
        out.explain("formatted")
        return out.select("method", "agg", "n_initial", "l_hits", "stop_rule", "direct", "associated", "queries", "cost_ms")

    def _srs(self):
        n = min(self.how.n, measures.max_initial(self.limit, self.delay_ms)) if self.limit else self.how.n
        if self.how.mode == "walks":
            walked = drilldown.walks(self.source, 40 * n, self.seed)
            draws = drilldown.reject(walked, seed=self.seed).orderBy("walk").limit(n)
            asked, size = walked.agg(F.sum("queries").alias("queries")), drilldown.est_size(walked)
        else:
            draws = srs(self.source.frame(), n, self.seed)
            asked, size = draws.agg(F.count(F.lit(1)).alias("queries")), self.source.frame().agg(F.count(F.lit(1)).cast("double").alias("size"))
        count = draws.agg(F.count(F.lit(1)).alias("direct"))
        spent = count.crossJoin(asked).select(F.col("direct").alias("n_initial"), F.lit(None).cast("long").alias("l_hits"), F.lit("cap").alias("stop_rule"), "direct", F.lit(0).cast("long").alias("associated"), "queries", (F.col("queries") * self.delay_ms).alias("cost_ms"))
        return draws, estimators.est_mean(draws), spent, ("y", "y"), size

    def _neighborhood(self):
        h, s = self.how, self.source
        eta = neighborhood.limit_value(s, h.eta, h.side)
        n = h.n
        if self.limit:
            most = max(1, measures.max_initial(self.limit, self.delay_ms))
            n = min(n, most) if n else most
        draws = cut(neighborhood.initial(s, h.k, n, eta, self.seed, h.side))  # a sample; several aggregates read it
        nets = cut(neighborhood.expand(draws, s, eta, h.side))
        spent = neighborhood.costs(nets, s, delay_ms=self.delay_ms)
        rule = draws.agg(F.coalesce(F.max("stop_rule"), F.lit("cap")).alias("stop_rule"))
        avg = estimators.est_combined(nets, h.k) if h.k else estimators.est_rule2(nets)
        if h.policy is not None:
            nets = cut(neighborhood.expand_adaptive(draws, s, eta, h.policy, h.k, h.side))
            avg = estimators.est_poststratified(nets, h.k, stratum_rule=h.stratum_rule)
        return nets, avg, spent.crossJoin(rule), ("net_max", "net_min"), s.frame().agg(F.count(F.lit(1)).cast("double").alias("size"))

    def _subspace(self):
        h, s = self.how, self.source
        eta = neighborhood.limit_value(s, h.eta, h.side)
        parts = subspace.partition(s, h.width, list(h.attrs) if h.attrs else None)
        m = measures.max_subspaces(self.limit, self.delay_ms) if self.limit else h.m
        chosen = subspace.choose(parts, m=m, fraction=None if m else h.fraction, seed=self.seed)
        sampled = cut(subspace.sample(parts, chosen, h.n1, h.n2, eta, self.seed, h.side))
        sized = cut(subspace.sizes(parts, chosen))
        if "keep" in s.extra:
            total = lambda v: estimators.est_subspace_total(subspace.groups(sampled, sized, value=v)).agg(F.sum("total").alias("t"))
            above, below = total(F.when(F.col("keep"), F.col("y")).otherwise(0)), total(F.when(F.col("keep"), 1).otherwise(0))
            avg = above.withColumnRenamed("t", "a").crossJoin(below).select(F.lit("avg").alias("agg"), F.try_divide("a", "t").alias("estimate"))
            sampled = sampled.where("keep")
        else:
            avg = estimators.est_subspace_avg(estimators.est_subspace_total(subspace.groups(sampled, sized)))
        spent = subspace.costs(sampled, sized, page_size=s.page_size or 50, delay_ms=self.delay_ms)
        hits = sampled.agg(F.count(F.lit(1)).alias("n_initial"), F.count_if("hit").alias("l_hits"))
        size = subspace.est_size(sized, parts.agg(F.count_distinct("subspace").alias("M")))
        return sampled, avg, spent.crossJoin(hits).withColumn("stop_rule", F.lit("sub-spaces")), ("y", "y"), size

    def observed(self) -> tuple[DataFrame, Observation]:
        """run(), and an Observation that holds rows, direct units and cost once the result has been computed."""
        seen = Observation("estimates")
        return self.run().observe(seen, F.count(F.lit(1)).alias("rows"), F.max("direct").alias("direct"), F.max("cost_ms").alias("cost_ms")), seen

    def _grouped(self) -> DataFrame:
        """Groups come from a source's declared values: group columns become inputs of their own, and every group is sampled by itself.

        Group columns, method, agg, estimate, and the group's direct, associated, queries and cost_ms.
        """
        if set(self.aggs) - {"avg", "max", "min"}:
            raise ValueError("grouped estimates are made for avg, max and min")
        s = self.source
        inputs = (*s.inputs, *[InputAttr(g, "categorical") for g in self.groups if g not in [a.name for a in s.inputs]])
        s = replace(s, inputs=inputs)
        by = [a.cell for a in inputs if a.name in self.groups]
        kinds, spent = getattr(self, "_grouped_" + type(self.how).__name__.lower())(s, by)
        out = None
        for agg in self.aggs:
            part = kinds[agg]().join(spent, by).select(*[F.col(c).alias(c[3:]) for c in by], "agg", "estimate", "direct", "associated", "queries", "cost_ms")
            out = part if out is None else out.unionByName(part)
        return out.withColumn("method", F.lit(type(self.how).__name__.lower()))

    def _grouped_subspace(self, s: HiddenSource, by: list[str]):
        h = self.how
        eta = neighborhood.limit_value(s, h.eta, h.side)
        parts = subspace.partition(s, h.width)
        keys = parts.select(*by, "subspace").distinct()
        chosen = subspace.choose(parts, m=h.m, fraction=None if h.m else h.fraction, seed=self.seed)
        sampled = subspace.sample(parts, chosen, h.n1, h.n2, eta, self.seed, h.side)
        sized = subspace.sizes(parts, chosen)
        totals = estimators.est_subspace_total(subspace.groups(sampled, sized).join(keys, "subspace"))
        kinds = {"avg": lambda: estimators.est_subspace_avg(totals, by), "max": lambda: estimators.est_max(totals, by, "max_y"), "min": lambda: estimators.est_min(totals, by, "min_y")}
        return kinds, subspace.costs(sampled.select("subspace", *by), sized.join(keys, "subspace"), by, s.page_size or 50, self.delay_ms)

    def _grouped_srs(self, s: HiddenSource, by: list[str]):
        if self.how.mode != "ideal":
            raise ValueError("grouped plain sampling takes ideal draws")
        u = draw_key(self.seed, "srs", *by, "key")
        ranked = s.frame().withColumn("draw_no", F.row_number().over(Window.partitionBy(*by).orderBy(u, "key")))
        draws = cut(ranked.where(F.col("draw_no") <= self.how.n))  # n rows a group at most
        kinds = {"avg": lambda: estimators.est_mean(draws, by), "max": lambda: estimators.est_max(draws, by), "min": lambda: estimators.est_min(draws, by)}
        spent = draws.groupBy(*by).agg(F.count(F.lit(1)).alias("direct")).select(*by, "direct", F.lit(0).cast("long").alias("associated"), F.col("direct").alias("queries"), (F.col("direct") * self.delay_ms).alias("cost_ms"))
        return kinds, spent

    def _grouped_neighborhood(self, s: HiddenSource, by: list[str]):
        """Networks do not leave a group, as a group column's category is its value."""
        h = self.how
        if h.policy is not None:
            raise ValueError("grouped estimates take a fixed limit")
        eta = neighborhood.limit_value(s, h.eta, h.side)
        draws = cut(neighborhood.initial(s, h.k, h.n, eta, self.seed, h.side, by=by))
        nets = cut(neighborhood.expand(draws, s, eta, h.side))
        avg = (lambda: estimators.est_combined(nets, h.k, by)) if h.k else lambda: estimators.est_rule2(nets, by)
        kinds = {"avg": avg, "max": lambda: estimators.est_max(nets, by, "net_max"), "min": lambda: estimators.est_min(nets, by, "net_min")}
        return kinds, neighborhood.costs(nets, s, by, self.delay_ms).select(*by, "direct", "associated", "queries", "cost_ms")


def approx(source: HiddenSource) -> Approx:
    return Approx(source)


# The accepted text: one aggregate over the measure, a predicate, and grouping columns.
_STATEMENT = re.compile(r"^\s*select\s+(?:(?P<keys>[\w\s,]+?)\s*,\s*)?(?P<agg>avg|max|min|sum)\s*\(\s*(?P<measure>\w+)\s*\)\s+from\s+\w+(?:\s+where\s+(?P<where>.+?))?(?:\s+group\s+by\s+(?P<group>[\w\s,]+?))?\s*;?\s*$", re.I | re.S)


def approx_sql(text: str, source: HiddenSource, method=None) -> DataFrame:
    """Answer `select [keys,] AGG(measure) from t [where ..] [group by keys]` approximately. Predicates go to Spark's own parser."""
    m = _STATEMENT.match(text)
    if not m:
        raise ValueError("expected: select [keys,] avg|max|min|sum(measure) from source [where ..] [group by keys]")
    if m["measure"] != source.measure:
        raise ValueError(f"the source measures {source.measure}, not {m['measure']}")
    names = lambda s: tuple(x.strip() for x in s.split(",")) if s else ()
    if names(m["keys"]) and set(names(m["keys"])) - set(names(m["group"])):
        raise ValueError("selected columns must be grouped")
    q = approx(source).agg(m["agg"].lower()).method(method or SubSpace())
    if m["where"]:
        q = q.where(m["where"])
    return (q.group_by(*names(m["group"])) if m["group"] else q).run()
