"""Connected components and closures over frames of links, without collecting links or members."""

from __future__ import annotations

import sys
from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deepsample.plans.lineage import cut

# Shipped with the task: executors need no copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])

#: Up to so many links the components are found in one task; a count decides.
ONE_TASK_LINKS = 200_000


def components(links: DataFrame, one_task_links: int = ONE_TASK_LINKS, max_rounds: int = 60) -> DataFrame:
    """(node, root): the least node of each component of links (a, b)."""
    links = cut(links.select("a", "b").distinct())
    kind = links.schema["a"].dataType.simpleString()
    if links.count() <= one_task_links:
        return links.coalesce(1).mapInPandas(_union_find, f"node {kind}, root {kind}")
    now, mark = links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), None
    for _ in range(max_rounds):
        twice = now.union(now.select("b", "a"))
        least = twice.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = twice.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a > b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        now = cut(large.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b"))).distinct())
        got = tuple(now.agg(F.count(F.lit(1)), F.expr("bit_xor(xxhash64(a, b))")).first())
        if got == mark:
            break
        mark = got
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    rooted = now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    alone = links.select(F.col("a").alias("node")).union(links.select("b")).distinct().join(rooted, "node", "left_anti")
    return rooted.unionByName(alone.select("node", F.col("node").alias("root")))


def _union_find(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    up: dict = {}

    def find(x):
        while up.setdefault(x, x) != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for frame in frames:
        for a, b in zip(frame["a"], frame["b"]):
            a, b = find(a), find(b)
            up[max(a, b)] = min(a, b)
    nodes = list(up)
    if nodes:
        yield pd.DataFrame({"node": nodes, "root": [find(x) for x in nodes]})


def closure(seeds: DataFrame, links: DataFrame, max_rounds: int = 200) -> tuple[DataFrame, bool]:
    """(seed_no, node, round) of all nodes reached from seeds (seed_no, node), and whether the round cap cut it short.

    The frontier is small beside the links and is joined by an equi-join; visited nodes are removed by an anti-join.
    """
    both = cut(links.select("a", "b").union(links.select("b", "a")).distinct())
    visited = cut(seeds.select("seed_no", "node", F.lit(0).alias("round")).distinct())
    frontier = visited
    for number in range(1, max_rounds + 1):
        reached = frontier.select("seed_no", F.col("node").alias("a")).join(both, "a").select("seed_no", F.col("b").alias("node")).distinct()
        frontier = cut(reached.join(visited.select("seed_no", "node"), ["seed_no", "node"], "left_anti").withColumn("round", F.lit(number)))
        if frontier.isEmpty():
            return visited, False
        visited = visited.unionByName(frontier)
        if number % 3 == 0:
            visited = cut(visited)
    return visited, True
