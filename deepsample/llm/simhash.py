"""SimHash near-dedup with BK-trees.

Fingerprints are linked when they differ in at most RADIUS = 2 bits; components are what links reach. A BK-tree keeps
children under the integer Hamming distance to their parent, and a lookup follows only edges within RADIUS of the
distance to the node. All fingerprints of a corpus have no proven size bound, so their trees are not broadcast:
they are sharded by pigeonhole (of three disjoint bit blocks, two fingerprints within 2 bits agree in one), and
a fingerprint is routed to its three shards. A shard with more than MAX_SHARD fingerprints is refined by the same rule
on its remaining bits; after LEVELS refinements at most 13 free bits are left, so no shard exceeds 8,192 distinct
fingerprints whatever the data. Each shard emits a spanning star for each of its components, never all pairs.

Defined cases: a null or empty text, or one of blanks only, has fingerprint 0 and links like any other; rows with a null
doc_id link too, but a component's id is its least non-null doc_id; equal rows are linked at distance 0.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

common.by_value(__name__)

SHINGLE, SEED, RADIUS, MAX_SHARD, LEVELS = 3, 42, 2, 2048, 4


def fingerprint(text: bytes | None) -> int:
    """64 majority bits over the XXH64 of all word shingles, repeats included."""
    words = text.lower().split() if text else []  # bytes.lower and bytes.split touch ASCII only
    if not words:
        return 0
    whole = b" ".join(words)
    if len(words) <= SHINGLE:
        return xxhash.xxh64_intdigest(whole, SEED)
    size = np.fromiter(map(len, words), np.int64, len(words))
    end = np.cumsum(size + 1) - 1
    start = end - size
    digest = xxhash.xxh64_intdigest
    return majority(np.array([digest(whole[s:e], SEED) for s, e in zip(start[: 1 - SHINGLE].tolist(), end[SHINGLE - 1 :].tolist())], "<u8"))


def majority(hashes: np.ndarray) -> int:
    """The bits that are set in over half of the hashes (little-endian 64-bit values)."""
    ones = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes), bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fp) with fp as a signed 64-bit value."""

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        fp = np.array([fingerprint(t) for t in common.texts_as_bytes(batch.column(1))], np.uint64).view(np.int64)
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp)], ["doc_id", "fp"])

    return common.map_batches(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), per_batch, "doc_id long, fp long")


class BKTree:
    """Nodes are fingerprints; children[i] maps a distance to a child's number."""

    def __init__(self, radius: int = RADIUS):
        self.radius, self.values, self.children = radius, [], []

    def near(self, value: int) -> list[int]:
        """Numbers of the nodes within the radius of value."""
        found, values, children, radius = [], self.values, self.children, self.radius
        todo = [0] if values else []
        while todo:
            node = todo.pop()
            apart = (values[node] ^ value).bit_count()
            if apart <= radius:
                found.append(node)
            below = children[node]
            if len(below) <= 2 * radius:
                todo += [child for edge, child in below.items() if abs(edge - apart) <= radius]
            else:
                todo += [below[edge] for edge in range(max(apart - radius, 0), apart + radius + 1) if edge in below]
        return found

    def add(self, value: int) -> None:
        at, number, values = 0, len(self.values), self.values
        while values:
            below = self.children[at]
            apart = (values[at] ^ value).bit_count()
            if apart not in below:
                below[apart] = number
                break
            at = below[apart]
        values.append(value)
        self.children.append({})

    def near_then_add(self, value: int) -> list[int]:
        found = self.near(value)
        self.add(value)
        return found


def shard_stars(members: list[int]) -> list[tuple[int, int]]:
    """(member, root) for every member of a shard that a lookup links to an earlier one."""
    tree, root = BKTree(), []

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for number, value in enumerate(members):
        root.append(number)
        for other in tree.near_then_add(value & 0xFFFFFFFFFFFFFFFF):
            a, b = find(other), find(number)
            root[max(a, b)] = min(a, b)
    return [(members[i], members[r]) for i in range(len(members)) if (r := find(i)) != i]


def _masks(free: int) -> list[int]:
    """Three disjoint masks that cover the set bits of free."""
    bits = [i for i in range(64) if free >> i & 1]
    third = -(-len(bits) // (RADIUS + 1))
    return [sum(1 << b for b in bits[k * third : (k + 1) * third]) for k in range(RADIUS + 1)]


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def _refine(routed: DataFrame, frees: dict[int, int]) -> tuple[DataFrame, dict[int, int]]:
    """Route every (fp, path, bits) to three finer shards. path numbers the chain of masks taken, bits are the agreed bits."""
    steps, after = [], {}
    for path, free in frees.items():
        for k, mask in enumerate(_masks(free)):
            new = path * (RADIUS + 1) + k + 1
            after[new] = free & ~mask
            steps.append((path, new, _signed(mask)))
    choices = F.array(*[F.when(F.col("path") == p, F.struct(F.lit(n).alias("path"), F.col("bits").bitwiseOR(F.col("fp").bitwiseAND(F.lit(m))).alias("bits"))) for p, n, m in steps])
    return routed.select("fp", F.inline(F.filter(choices, lambda c: c.isNotNull()))), after


def _stars(shards: DataFrame) -> DataFrame:
    """Stream shards, one after another within each task, through their trees."""

    def per_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, members = None, []

        def packed(out):
            return pa.RecordBatch.from_arrays([pa.array([a for a, _ in out], pa.int64()), pa.array([b for _, b in out], pa.int64())], ["u", "v"])

        for batch in batches:
            out = []
            for fp, path, bits in zip(*(c.to_pylist() for c in batch.columns)):
                if (path, bits) != key:
                    if len(members) > 1:
                        out += shard_stars(members)
                    key, members = (path, bits), []
                members.append(fp)
            if out:
                yield packed(out)
        if len(members) > 1 and (out := shard_stars(members)):
            yield packed(out)

    ordered = shards.repartition("path", "bits").sortWithinPartitions("path", "bits", "fp")
    return common.map_stream(ordered.select("fp", "path", "bits"), per_task, "u long, v long")


def links(distinct_fp: DataFrame, max_shard: int = MAX_SHARD) -> DataFrame:
    """Spanning links (u, v) between distinct fingerprints (column fp) within RADIUS bits."""
    routed, frees = _refine(distinct_fp.select("fp", F.lit(0).alias("path"), F.lit(0).cast("long").alias("bits")), {0: (1 << 64) - 1})
    parts = []
    for level in range(LEVELS):
        sizes = routed.groupBy("path", "bits").agg(F.count(F.lit(1)).alias("n"))
        several = sizes.where("n > 1")
        if level == LEVELS - 1:
            parts.append(_stars(routed))
            break
        hot = common.materialize(several.where(F.col("n") > max_shard).select("path", "bits"), "hot-shards")
        if hot.isEmpty():
            parts.append(_stars(routed))
            break
        parts.append(_stars(routed.join(hot, ["path", "bits"], "left_anti")))
        routed, frees = _refine(routed.join(hot, ["path", "bits"], "left_semi"), frees)
    out = parts[0]
    for more in parts[1:]:
        out = out.unionByName(more)
    return out


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(u, root): the least node of each component, by alternating large-star and small-star steps on files."""
    both = edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    now = common.materialize(both.distinct(), "links")
    mark = None
    for _ in range(max_rounds):
        # Large star: neighbours above u join the least of u and all its neighbours.
        twice = now.union(now.select(F.col("v"), F.col("u")))
        least = twice.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = twice.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        # Small star: neighbours below u, and u itself, join the least of them.
        below = large.where("u > v").distinct()
        low = below.groupBy("u").agg(F.min("v").alias("m"))
        joined = below.join(low, "u")
        small = joined.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", F.col("m").alias("v"))).distinct()
        new = common.materialize(small, "links")
        common.discard(now)
        now = new
        got = now.agg(F.count(F.lit(1)), F.expr("bit_xor(xxhash64(u, v))")).first()
        if tuple(got) == mark:
            break
        mark = tuple(got)
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now.select("u", F.col("v").alias("root"))


def assign(docs: DataFrame) -> DataFrame:
    """(doc_id, fp, root, component_id) of every document; the row-level table stays in the shared folder."""
    rows = common.materialize(fingerprints(docs), "fingerprints")
    groups = common.materialize(rows.groupBy("fp").agg(F.min("doc_id").alias("least")), "fingerprint-groups")
    edges = common.materialize(links(groups.select("fp")), "shard-links")
    if edges.isEmpty():
        named = groups.select("fp", F.col("fp").alias("root"), F.col("least").alias("component_id"))
    else:
        rooted = groups.join(components(edges), groups["fp"] == F.col("u"), "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
        best = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
        named = rooted.join(best, "root").select("fp", "root", "component_id")
    return rows.join(named, "fp").select("doc_id", "fp", "root", "component_id")


def near_dups(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id of every document."""
    return assign(docs).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, assigned: DataFrame | None = None) -> DataFrame:
    """One document of each component (of assigned, or else of assign(docs)): that with the least doc_id.

    Rows without doc_id cannot be named and are kept; rows that repeat a doc_id count as one document.
    """
    found = common.materialize(assign(docs) if assigned is None else assigned, "components")
    gone = found.where("doc_id <> component_id").select(F.col("doc_id").alias("__gone")).distinct()
    kept = docs.join(gone, F.col("doc_id") == F.col("__gone"), "left_anti")
    repeated = common.materialize(found.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").select(F.col("doc_id").alias("__twice")), "repeated-ids")
    if repeated.isEmpty():
        return kept
    twice = F.col("doc_id") == F.col("__twice")
    return kept.join(repeated, twice, "left_anti").unionByName(kept.join(repeated, twice, "left_semi").dropDuplicates(["doc_id"]))
