"""Neighbourhoods on cells: generated keys and equi-joins in place of distance joins.

Two records are neighbours if their inputs agree but for at most one: a numeric input may differ by `radius` bins, a
categorical one by value inside one category. Records of one cell are immediate neighbours (one answer shows them
together), others collateral ones.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deepsample.sources.hidden import NULL_BIN, HiddenSource

from . import graph


def cell_id(source: HiddenSource) -> Column:
    return F.concat_ws("|", *[F.col(c).cast("string") for c in source.cell_columns])


def numeric_keys(source: HiddenSource, radius: int = 1, both: bool = True) -> Column:
    """Array of cell structs next to this one: itself and one numeric input moved by up to radius bins."""
    cols = source.cell_columns

    def moved(name: str | None, by: int) -> Column:
        return F.struct(*[(F.col(c) + by if c == name else F.col(c)).alias(c) for c in cols])

    moves = [(a.cell, d) for a in source.inputs if a.kind == "numeric" for d in range(-radius if both else 1, radius + 1) if d]
    keys = [moved(None, 0)] if both else []
    keys += [F.when(F.col(name) != NULL_BIN, moved(name, d)) for name, d in moves]
    return F.filter(F.array(*keys), lambda k: k.isNotNull()) if keys else F.array()


def pairs(source: HiddenSource, cells: DataFrame, radius: int = 1, kinds: tuple[str, ...] = ("numeric", "categorical")) -> DataFrame:
    """(cell, neighbor, kind): every pair of present neighbour cells, each cell with itself as immediate.

    A category with very many values makes many pairs; networks use links(), which stay linear.
    """
    cols, groups = source.cell_columns, source.group_columns
    here = cells.select(*cols, *groups, cell_id(source).alias("cell"))
    there = here.select(*cols, *groups, F.col("cell").alias("neighbor"))
    parts = []
    if "numeric" in kinds:
        moved = here.select("cell", F.explode(numeric_keys(source, radius)).alias("k")).select("cell", "k.*")
        parts.append(moved.join(there, cols).select("cell", "neighbor"))
    if "categorical" in kinds:
        for a in source.inputs:
            if a.kind == "categorical":
                on = [a.group, *[c for c in cols if c != a.cell]]
                parts.append(here.select("cell", *on).join(there.select("neighbor", *on), on).select("cell", "neighbor"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.distinct().withColumn("kind", kind(F.col("cell"), F.col("neighbor")))


def kind(cell: Column, neighbor: Column) -> Column:
    return F.when(cell == neighbor, "immediate").otherwise("collateral")


def links(source: HiddenSource, active: DataFrame, radius: int = 1, by: tuple[str, ...] = ()) -> DataFrame:
    """(a, b) between active cells: numeric neighbours by key, categories through one virtual node each, cells with themselves."""
    cols = source.cell_columns
    prefix = [F.col(b).cast("string") for b in by]
    tag = lambda *rest: F.concat_ws("|", *prefix, *rest)
    own = tag(cell_id(source))
    out = active.select(own.alias("a"), own.alias("b"))
    if any(a.kind == "numeric" for a in source.inputs):
        moved = active.select(*by, own.alias("a"), F.explode(numeric_keys(source, radius, both=False)).alias("k")).select(*by, "a", "k.*")
        out = out.unionByName(moved.join(active.select(*by, *cols), [*by, *cols]).select("a", own.alias("b")))
    for a in source.inputs:
        if a.kind == "categorical":
            star = tag(F.lit(f"~{a.name}"), F.col(a.group), *[F.col(c).cast("string") for c in cols if c != a.cell])
            out = out.unionByName(active.select(own.alias("a"), star.alias("b")))
    return out


def networks(source: HiddenSource, active: DataFrame, radius: int = 1, by: tuple[str, ...] = ()) -> DataFrame:
    """active cells with `network`, the component they belong to; with `by`, one graph for each value of by."""
    active = active.withColumn("__node", F.concat_ws("|", *[F.col(b).cast("string") for b in by], cell_id(source)))
    roots = graph.components(links(source, active, radius, by))
    return active.join(roots, F.col("__node") == F.col("node")).drop("__node", "node").withColumnRenamed("root", "network")
