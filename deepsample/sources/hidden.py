"""A table as a hidden source: declared inputs, a measure, and answers to conjunctive queries only."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from deepsample.functions.draws import SEED, draw_key

#: What a missing numeric input is binned to: a value of its own, adjacent to nothing.
NULL_BIN = -(1 << 62)
NULL_CATEGORY = "(null)"


@dataclass(frozen=True)
class InputAttr:
    """An input attribute: numeric with a unit step, or categorical with categories known beforehand (default: the value)."""

    name: str
    kind: str = "numeric"
    unit: float = 1
    origin: float = 0
    categories: dict | None = None

    @property
    def cell(self) -> str:
        return f"in_{self.name}"

    @property
    def group(self) -> str:
        return f"cat_{self.name}"

    def columns(self) -> list[Column]:
        if self.kind == "numeric":
            exact = F.col(self.name) if self.unit == 1 and self.origin == 0 else (F.col(self.name) - self.origin) / self.unit
            return [F.coalesce(F.floor(exact).cast("long"), F.lit(NULL_BIN)).alias(self.cell)]
        value = F.coalesce(F.col(self.name).cast("string"), F.lit(NULL_CATEGORY))
        if self.categories:
            known = F.create_map(*[F.lit(str(x)) for pair in self.categories.items() for x in pair])
            return [value.alias(self.cell), F.coalesce(F.element_at(known, value), value).alias(self.group)]
        return [value.alias(self.cell), value.alias(self.group)]


@dataclass(frozen=True)
class Budget:
    """A source's limit: so many queries, or so much time at a price for each."""

    max_queries: int | None = None
    limit_ms: float | None = None
    price_ms: float = 250.0

    def queries(self) -> int | None:
        most = [self.max_queries] if self.max_queries is not None else []
        if self.limit_ms is not None:
            most.append(int(self.limit_ms // self.price_ms))
        return min(most, default=None)

    def cut(self, probes: DataFrame, order: str, cost: Column | None = None) -> DataFrame:
        """The probes that the budget still pays for, in order. probes is a frame of bounded size."""
        most = self.queries()
        if most is None:
            return probes
        spent = F.sum(cost if cost is not None else F.lit(1)).over(Window.orderBy(order).rowsBetween(Window.unboundedPreceding, 0))
        return probes.withColumn("__spent", spent).where(F.col("__spent") <= most).drop("__spent")


@dataclass(frozen=True)
class HiddenSource:
    """Records (key, y, inputs). A null measure is no record; a null input is a value of its own."""

    df: DataFrame
    inputs: tuple[InputAttr, ...]
    measure: str = "y"
    key: str = "key"
    page_size: int | None = None
    record_cap: int | None = None
    reports_total: bool = True
    extra: tuple[str, ...] = field(default=())

    @property
    def cell_columns(self) -> list[str]:
        return [a.cell for a in self.inputs]

    @property
    def group_columns(self) -> list[str]:
        return [a.group for a in self.inputs if a.kind == "categorical"]

    def frame(self) -> DataFrame:
        """Only what the methods read: key, y, input bins, and extra columns that predicates or groups need."""
        bins = [c for a in self.inputs for c in a.columns()]
        return self.df.where(F.col(self.measure).isNotNull()).select(F.col(self.key).alias("key"), F.col(self.measure).alias("y"), *bins, *self.extra)

    def where(self, predicate: str | Column, mode: str = "pushed") -> HiddenSource:
        """pushed: the form answers the predicate. residual: records are fetched anyway and carry `keep`."""
        if mode == "pushed":
            return replace(self, df=self.df.where(predicate))
        return replace(self, df=self.df.withColumn("keep", F.coalesce(F.expr(predicate) if isinstance(predicate, str) else predicate, F.lit(False))), extra=(*self.extra, "keep"))

    def probe(self, probes: DataFrame, seed: int = SEED) -> DataFrame:
        """Answer a batch of queries (probe_id and values of some cell columns) in one pass.

        Returns a row for each record on the first page: probe_id, total, overflow, page_row, key, y. A page holds the records
        of least draw key. Probes without a match are absent.
        """
        on = [c for c in probes.columns if c != "probe_id"]
        most = min(x for x in (self.page_size, self.record_cap, 1 << 30) if x)
        hits = self.frame().join(probes, on)
        total = hits.groupBy("probe_id").agg(F.count(F.lit(1)).alias("total"))
        by_probe = Window.partitionBy("probe_id").orderBy("__u", "key")
        page = hits.withColumn("__u", draw_key(seed, "page", "key")).withColumn("page_row", F.row_number().over(by_probe)).where(F.col("page_row") <= most)
        return page.join(total, "probe_id").select("probe_id", *([F.col("total")] if self.reports_total else []), (F.col("total") > most).alias("overflow"), "page_row", "key", "y")

    def cells(self, etas: list | None = None, side: str = "upper") -> DataFrame:
        """One row a cell: cnt, sum_y, max_y, min_y, and hits_i, hit_sum_i, hit_max_i, hit_min_i for each limit."""
        aggs = [F.count(F.lit(1)).alias("cnt"), F.sum("y").alias("sum_y"), F.max("y").alias("max_y"), F.min("y").alias("min_y")]
        for i, eta in enumerate(etas or []):
            hit = is_hit(F.col("y"), eta, side)
            aggs += [F.count_if(hit).alias(f"hits_{i}"), *(f(F.when(hit, F.col("y"))).alias(f"hit_{n}_{i}") for n, f in (("sum", F.sum), ("max", F.max), ("min", F.min)))]
        return self.frame().groupBy(*self.cell_columns, *self.group_columns).agg(*aggs)

    def prefix_counts(self, order: str | list[str] = "fixed", mask: bool = False) -> DataFrame:
        """Counts of the query tree: level, the bound inputs (null where free) and cnt. order="any" holds every subset of inputs.

        With mask, also which inputs are bound, as bits in the order of the inputs.
        """
        cols = self.cell_columns
        frame = self.frame().select(*cols)
        grouped = frame.cube(*cols) if order == "any" else frame.rollup(*(order if isinstance(order, list) else cols))
        names = order if isinstance(order, list) else cols
        bound = [(1 - F.grouping(c)).cast("int") for c in names]
        level = bound[0]
        for b in bound[1:]:
            level = level + b
        bits = F.lit(0)
        for i, c in enumerate(cols):
            bits = bits + (1 - F.grouping(c)).cast("int") * (1 << i)
        return grouped.agg(F.count(F.lit(1)).alias("cnt"), level.alias("level"), bits.alias("mask")).select("level", *cols, "cnt", *["mask"] * mask)


def is_hit(y: Column, eta, side: str = "upper") -> Column:
    """The limit condition. eta is a number, or a pair (lower, upper) for both sides."""
    if side == "upper":
        return y > F.lit(eta)
    if side == "lower":
        return y < F.lit(eta)
    low, high = eta
    return (y < F.lit(low)) | (y > F.lit(high))
