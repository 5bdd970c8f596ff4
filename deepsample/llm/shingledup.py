"""Near-dedup by SimHash and parity maps at a set similarity: texts are linked when the Jaccard similarity of their sets of five-word shingles is at least 0.8.

At this similarity fingerprints of 64 bits differ by some 10 bits, and by up to 14 in the given documents: too many for the bit blocks of
simhash, whose shards would be a few bits wide. So shards come from a prefix filter, which misses no pair: of a set of n
shingles in one order for all sets, the first n - ceil(0.8 n) + 1 are its prefix, and two sets that are similar enough share a
shingle of their prefixes. Any order is right; shingles that are frequent in a bounded sample come last, so that common passages
make few candidates. A shingle with several sets is a shard. In a shard the sets' parity maps are compared: a bit is set if an odd
number of the set's shingles hash to it, so two maps never differ in more bits than the sets in shingles, and sets of n and m shingles
that are similar enough differ in at most (n + m) / 9. That misses no link, and the exact similarity of the sets decides. Maps have about a
bit for each shingle, MAX_BITS at most; the longer of two folds into the shorter, and sets similar enough are at most one width apart.
A shard of over MAX_SHARD sets is cut into blocks of that size, and every two blocks meet.

A group of many near copies would make a quadratic number of pairs, so a block gives all its candidates only if they are at most
PAIRS_A_ROW for each of its rows, and else those of a spanning forest, nearest by parity map first. Candidates of forests are compared
before the others, and components found so far need no pair inside. Shards that gave all are done; the few others come again, with the
components found as one: by turns each set with a centre of its shards within RADIUS bits of its SimHash fingerprint, or by forests in
another order. Once all pairs across components are at most PAIRS_A_ROW for each row of the first scan, or after ROUNDS rounds, what
is left is given whole, whatever the fingerprints.

A set does not tell how often a shingle occurs, so texts that agree in most of what they say, repeats included, can have unlike sets. Those the
fingerprints of the query op2_ tell: keep_one also looks them up in the BK-trees of simhash, and what either rule links is one component.

Defined cases: words are split and lowered as in simhash; a text of fewer than five words is one shingle; null, empty and blank
texts have the empty set and are equal; a component's id is its least non-null doc_id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import common, simhash

common.by_value(__name__)

SHINGLE, SEED, RADIUS, MAX_SHARD = 5, 42, 22, 2048
#: Similarity from which texts are linked, as a fraction of whole numbers.
PART, WHOLE = 4, 5
#: Widths of parity maps, powers of two; they bear on speed, not on results. A map far narrower than its set is like any other such map.
MIN_BITS, MAX_BITS = 64, 16384
#: Bounds of the sample (documents) and of the frequent shingles that set the order; they bear on speed, not on results.
MAX_SAMPLE, MAX_FREQUENT = 8_000, 100_000
#: Rounds over shards that have more candidates than PAIRS_A_ROW for each row.
ROUNDS, PAIRS_A_ROW = 6, 1
#: Up to so many links, components are found in the driver (some MB); more take simhash.components.
FEW_LINKS = 200_000


def shingles(text: bytes | None) -> np.ndarray:
    """Distinct XXH64 of the word shingles, ascending."""
    words = text.lower().split() if text else []  # bytes.lower and bytes.split touch ASCII only
    if not words:
        return np.zeros(0, np.int64)
    whole = b" ".join(words)
    if len(words) <= SHINGLE:
        return np.array([xxhash.xxh64_intdigest(whole, SEED)], np.uint64).view(np.int64)
    size = np.fromiter(map(len, words), np.int64, len(words))
    end = np.cumsum(size + 1) - 1
    start = end - size
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(whole[s:e], SEED) for s, e in zip(start[: 1 - SHINGLE].tolist(), end[SHINGLE - 1 :].tolist())], np.uint64)
    return np.unique(hashes.view(np.int64))


def set_id(h: np.ndarray) -> int:
    return int(np.array([xxhash.xxh64_intdigest(h.tobytes(), SEED)], np.uint64).view(np.int64)[0])


def parity(h: np.ndarray) -> bytes:
    """The parity map of a set, little-endian."""
    bits = min(MAX_BITS, max(MIN_BITS, 1 << (len(h) - 1).bit_length() if len(h) else 0))
    odd = np.bincount((h.view(np.uint64) % np.uint64(bits)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def prefix(h: np.ndarray, frequent: np.ndarray, count: np.ndarray) -> np.ndarray:
    """The shingles that come first by (count in the sample, hash); frequent is ascending."""
    n = len(h)
    if not n:
        return h
    seen = np.zeros(n, np.int64)
    if len(frequent):
        at = np.minimum(np.searchsorted(frequent, h), len(frequent) - 1)
        seen = np.where(frequent[at] == h, count[at], 0)
    return h[np.lexsort((h, seen))[: n - -(-PART * n // WHOLE) + 1]]


def _text() -> F.Column:
    return F.col("text").cast("string")


def frequent(docs: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Shingles of at least three texts of a sample by hash, and their counts."""
    share = min(1.0, MAX_SAMPLE / max(1, docs.count()))
    some = docs.where(F.pmod(F.xxhash64(_text(), F.lit(1)), F.lit(1 << 20)) < int(share * (1 << 20))).select(F.xxhash64(_text()).alias("t"), _text().alias("text"))

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = dict(zip(batch.column(0).to_pylist(), common.texts_as_bytes(batch.column(1))))  # copies in a batch count once
        h, n = np.unique(np.concatenate([shingles(t) for t in texts.values()]), return_counts=True)
        return pa.RecordBatch.from_arrays([pa.array(h), pa.array(n)], ["h", "n"])

    counts = common.map_batches(some, per_batch, "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).where("n > 2")
    got = counts.orderBy(F.desc("n"), "h").limit(MAX_FREQUENT).orderBy("h").toArrow()
    return got.column("h").to_numpy(), got.column("n").to_numpy()


def described(docs: DataFrame) -> DataFrame:
    """(doc_id, t, id, n, fp, map, prefix, print) of every document: hash of the text, of the set, size of the set, its fingerprint, parity map and
    prefix, and the text's fingerprint as in simhash.
    """
    known, count = frequent(docs)
    sent = docs.sparkSession.sparkContext.broadcast((known, count))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(_text()).alias("t"), _text().alias("text"))

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = common.texts_as_bytes(batch.column(2))
        sets = list(map(shingles, texts))
        return pa.RecordBatch.from_arrays(
            [
                *batch.columns[:2],
                pa.array([set_id(h) for h in sets], pa.int64()),
                pa.array(list(map(len, sets)), pa.int64()),
                pa.array(np.array([simhash.majority(h) for h in sets], np.uint64).view(np.int64)),
                pa.array(list(map(parity, sets)), pa.binary()),
                pa.array([prefix(h, *sent.value) for h in sets], pa.list_(pa.int64())),
                pa.array(np.array(list(map(simhash.fingerprint, texts)), np.uint64).view(np.int64)),
            ],
            ["doc_id", "t", "id", "n", "fp", "map", "prefix", "print"],
        )

    return common.map_batches(rows, per_batch, "doc_id long, t long, id long, n long, fp long, map binary, prefix array<long>, print long")


def _sets(docs: DataFrame, texts: DataFrame) -> DataFrame:
    """(id, h) with h the set as bytes, of one text (column t) for each set."""
    rows = docs.select(F.xxhash64(_text()).alias("t"), _text().alias("text")).join(texts, "t", "left_semi").select("text")

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        sets = {set_id(h): h.tobytes() for h in map(shingles, common.texts_as_bytes(batch.column(0)))}
        return pa.RecordBatch.from_arrays([pa.array(list(sets), pa.int64()), pa.array(list(sets.values()), pa.binary())], ["id", "h"])

    return common.map_batches(rows, per_batch, "id long, h binary").dropDuplicates(["id"])


def _similar(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (u, v), which are materialized, whose sets are similar enough."""
    some = sets.join(pairs.select(F.explode(F.array("u", "v")).alias("id")).distinct(), "id", "left_semi")
    both = pairs.join(some.select(F.col("id").alias("u"), F.col("h").alias("a")), "u").join(some.select(F.col("id").alias("v"), F.col("h").alias("b")), "v")

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        keep = []
        for a, b in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist()):
            a, b = np.frombuffer(a, np.int64), np.frombuffer(b, np.int64)
            shared = len(np.intersect1d(a, b, assume_unique=True))
            keep.append(shared * WHOLE >= PART * (len(a) + len(b) - shared))
        return batch.select(["u", "v"]).filter(pa.array(keep, pa.bool_()))

    return common.map_batches(both.select("u", "v", "a", "b"), per_batch, "u long, v long")


def components(found: DataFrame) -> DataFrame:
    """(u, root): the least node of each component of found, which is materialized."""
    if found.count() > FEW_LINKS:
        return simhash.components(found)
    up: dict[int, int] = {}

    def find(i: int) -> int:
        while up.setdefault(i, i) != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    for u, v in found.select("u", "v").collect():
        a, b = find(u), find(v)
        up[max(a, b)] = min(a, b)
    return found.sparkSession.createDataFrame([(i, find(i)) for i in list(up)], "u long, root long")


#: Bytes of map differences at a time.
BLOCK_BYTES = 8 << 20


def close(n: np.ndarray, maps: list[bytes], roots: np.ndarray, asks: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(i, j, slack): the pairs of a block's sets of different roots that can be similar enough, but for pairs that only ask.

    slack tells by how much the maps are nearer than they need be.
    """
    bytes_ = np.fromiter(map(len, maps), np.int64, len(maps))
    got = []
    for width in np.unique(bytes_):
        own, wider = np.flatnonzero(bytes_ == width), np.flatnonzero(bytes_ == 2 * width)
        words = int(width) // 8
        a = np.frombuffer(b"".join(maps[i] for i in own), np.uint64).reshape(len(own), words)
        b = np.frombuffer(b"".join(maps[i] for i in wider), np.uint64).reshape(len(wider), 2 * words)
        b = np.concatenate([a, b[:, :words] ^ b[:, words:]])
        other = np.concatenate([own, wider])
        step = max(1, BLOCK_BYTES // (8 * words * len(b)))
        for s in range(0, len(own), step):
            i = own[s : s + step, None]
            least, most = np.minimum(n[i], n[other]), np.maximum(n[i], n[other])
            fits = (roots[i] != roots[other]) & (least * WHOLE >= most * PART) & ~(asks[i] & asks[other]) & ((i < other) | (bytes_[other] != width))
            if not fits.any():
                continue
            apart = np.bitwise_count(a[s : s + step, None] ^ b).sum(2, dtype=np.int64)
            slack = (WHOLE - PART) * (least + most) - (WHOLE + PART) * apart
            x, y = np.nonzero(fits & (slack >= 0))
            got.append((own[s + x], other[y], slack[x, y]))
    return tuple(np.concatenate(x) if x else np.zeros(0, np.int64) for x in zip(*got)) if got else (np.zeros(0, np.int64),) * 3


def _blocks(members: DataFrame, facts: DataFrame, max_shard: int, per_block, schema: str) -> DataFrame:
    """per_block(h, ids, roots, i, j, slack) for the candidates of every block of members (h, id, root), with facts (id, n, map)."""
    size = F.count(F.lit(1)).over(Window.partitionBy("h"))
    own = members.withColumn("blocks", F.ceil(size / max_shard)).withColumn("own", F.expr("pmod(xxhash64(id), blocks)"))
    asked = own.withColumn("block", F.explode(F.sequence("own", F.col("blocks") - 1))).withColumn("asks", F.expr("own < block"))
    # The maps, which are far wider, come last and move once.
    ordered = asked.join(facts.select("id", "n", "map"), "id").repartition("h", "block").sortWithinPartitions("h", "block", "asks", "id").select("h", "block", "asks", "id", "n", "map", "root")

    def per_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, rows, out = None, [], []

        def done():
            if len(rows) > 1:
                asks, ids, n, maps, roots = zip(*rows)
                ids, roots = np.array(ids, np.int64), np.array(roots, np.int64)
                i, j, slack = close(np.array(n, np.int64), maps, roots, np.array(asks, bool))
                if len(i):
                    yield per_block(key[0], ids, roots, i, j, slack)

        for batch in batches:
            for h, number, *row in zip(*(c.to_pylist() for c in batch.columns)):
                if (h, number) != key:
                    out += done()
                    key, rows = (h, number), []
                rows.append(row)
            if out:
                yield pa.Table.from_batches(out).combine_chunks().to_batches()[0]
                out = []
        yield from done()

    return common.map_stream(ordered, per_task, schema)


def forest(roots: np.ndarray, i: np.ndarray, j: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Which of the pairs (i, j) of different roots make up a spanning forest over the roots, pairs that come first in order preferred."""
    chosen = np.zeros(len(i), bool)
    at = np.unique(roots, return_inverse=True)[1]
    a, b, left = at[i[order]], at[j[order]], np.arange(len(i))
    nodes = np.arange(at.max() + 1)
    while len(left):
        best = np.full(len(nodes), len(i))
        np.minimum.at(best, a, np.arange(len(left)))
        np.minimum.at(best, b, np.arange(len(left)))
        has = np.flatnonzero(best < len(i))
        take = best[has]
        chosen[order[left[take]]] = True
        up = nodes.copy()
        up[has] = a[take] + b[take] - has  # each root joins the other end of its first pair; two that chose each other keep one of them
        up = np.where((up[up] == nodes) & (nodes < up), nodes, up)
        while (up != up[up]).any():
            up = up[up]
        a, b = up[a], up[b]
        apart = a != b
        a, b, left = a[apart], b[apart], left[apart]
    return chosen


def candidates(members: DataFrame, facts: DataFrame, max_shard: int, pairs_a_row: float, number: int) -> DataFrame:
    """(u, v, tree, h): pairs of different roots that can be similar enough.

    A block gives all of them, or if they are more than pairs_a_row for each row, those of a spanning forest (tree), with its h.
    """

    def per_block(h, ids, roots, i, j, slack):
        u, v, near = np.minimum(ids[i], ids[j]), np.maximum(ids[i], ids[j]), slack + 1
        if number:  # candidates that were refuted shall not be the only ones tried
            near = near * ((u ^ v).view(np.uint64) * np.uint64(2 * number + 0x9E3779B97F4A7C15) >> np.uint64(48)).astype(np.int64)
        tree = forest(roots, i, j, np.lexsort((v, u, -near))) if len(i) > 1 else np.ones(1, bool)
        rest = len(i) > pairs_a_row * len(ids)
        if rest:
            u, v, tree = u[tree], v[tree], tree[tree]
        return pa.RecordBatch.from_arrays([pa.array(u), pa.array(v), pa.array(tree), pa.array([h if rest else None] * len(u), pa.int64())], ["u", "v", "tree", "h"])

    return _blocks(members, facts, max_shard, per_block, "u long, v long, tree boolean, h long")


def links(docs: DataFrame, rows: DataFrame, pairs_a_row: float = PAIRS_A_ROW, max_shard: int = MAX_SHARD) -> DataFrame:
    """Links (u, v) between different sets that connect what similarity connects. rows: described(docs)."""
    spark, shard = docs.sparkSession, Window.partitionBy("h")
    found = tested = spark.createDataFrame([], "u long, v long")
    roots = spark.createDataFrame([], "u long, root long")
    entries = rows.select(F.explode("prefix").alias("h"), "id")
    several = entries.select("*", F.min("id").over(shard).alias("lo"), F.max("id").over(shard).alias("hi")).where("lo <> hi")
    members = common.materialize(several.select("h", "id").distinct(), "shingle-shards")
    if members.isEmpty():
        return found
    sets = facts = None

    def rooted(pairs: DataFrame) -> DataFrame:
        """The pairs across the components found so far."""
        of = [roots.select(F.col("u").alias(c), F.col("root").alias(f"{c}_root")) for c in ("u", "v")]
        return pairs.join(of[0], "u", "left").join(of[1], "v", "left").where(F.coalesce("u_root", "u") != F.coalesce("v_root", "v")).select("u", "v")

    def verified(pairs: DataFrame) -> None:
        """Add what is similar enough of the pairs not tested before to found, and name the components found so far."""
        nonlocal found, tested, roots
        new = common.materialize(rooted(pairs).join(tested, ["u", "v"], "left_anti"), "shingle-pairs")
        if new.isEmpty():
            return
        tested = tested.unionByName(new)
        before, found = found, common.materialize(found.unionByName(_similar(new, sets)), "similar-sets")
        common.discard(before)
        if not found.isEmpty():
            roots = components(found)

    total = members.count()
    for number in range(ROUNDS + 1):
        whole = number == ROUNDS
        if not number:
            facts = rows.groupBy("id").agg(F.min("n").alias("n"), F.min("fp").alias("fp"), F.min("map").alias("map"))
            own = members.withColumn("root", F.col("id"))
        else:
            own = common.materialize(members.join(roots.withColumnRenamed("u", "id"), "id", "left").select("h", "id", F.coalesce("root", "id").alias("root")), "shingle-members")
            of_root = own.groupBy("h", "root").agg(F.count(F.lit(1)).alias("c")).groupBy("h").agg(F.sum("c").alias("c"), F.sum(F.col("c") * F.col("c")).alias("inside"))
            todo = of_root.agg(F.sum(F.col("c") * F.col("c") - F.col("inside")) / 2).first()[0]
            if not todo:
                break
            whole = whole or todo <= pairs_a_row * total
        if number % 2 and not whole:
            about = own.join(facts.select("id", "n", "fp"), "id")
            centre = about.groupBy("h").agg(F.min(F.struct(F.xxhash64("id", F.lit(number)), F.col("id").alias("other"), F.col("n").alias("m"), F.col("fp").alias("f"), F.col("root").alias("its"))).alias("c"))
            near = (F.least("n", "c.m") * WHOLE >= F.greatest("n", "c.m") * PART) & (F.bit_count(F.col("fp").bitwiseXOR(F.col("c.f"))) <= RADIUS)
            stars = about.join(centre, "h").where((F.col("root") != F.col("c.its")) & near).groupBy("id").agg(F.min("c").alias("c")).select("id", "c.other")
            verified(stars.select(F.least("id", "other").alias("u"), F.greatest("id", "other").alias("v")).distinct())
            common.discard(own)
            continue
        tried = common.materialize(candidates(own, facts, max_shard, float("inf") if whole else pairs_a_row, number), "shingle-tries")
        pairs = common.materialize(tried.groupBy("u", "v").agg(F.max("tree").alias("tree")), "shingle-candidates")
        if not number:
            # Later candidates are sets of these: a block's forest holds each of its sets that has a candidate.
            ids = common.materialize(pairs.select(F.explode(F.array("u", "v")).alias("id")).distinct(), "shingle-suspects")
            texts = common.materialize(rows.join(ids, "id", "left_semi").groupBy("id").agg(F.min("t").alias("t")).select("t"), "shingle-texts")
            sets = common.materialize(_sets(docs, texts), "shingle-sets")
            facts = common.materialize(facts.join(ids, "id", "left_semi"), "shingle-facts")
        verified(pairs.where("tree"))
        verified(pairs.where("not tree"))
        more = common.materialize(tried.where("h is not null").select("h").distinct(), "open-shards")
        before, members = members, common.materialize(members.join(more, "h", "left_semi").join(facts.select("id"), "id", "left_semi"), "shingle-shards")
        for past in (before, own, tried, pairs, more):
            common.discard(past)
        if members.isEmpty():
            break
    return found


def print_links(rows: DataFrame) -> DataFrame:
    """Links (u, v) between the sets of texts whose fingerprints the BK-trees of simhash link. rows: described(docs)."""
    prints = common.materialize(rows.select("id", F.col("print").alias("fp")).distinct(), "fingerprints")
    groups = common.materialize(prints.select("fp").distinct(), "fingerprint-groups")
    near = common.materialize(simhash.links(groups), "shard-links")
    if not near.isEmpty():
        prints = prints.join(components(near), F.col("fp") == F.col("u"), "left").select("id", F.coalesce("root", "fp").alias("fp")).distinct()
    several = prints.groupBy("fp").agg(F.min("id").alias("u"), F.max("id").alias("most")).where("u <> most").select("fp", "u")
    return prints.join(several, "fp").where("id <> u").select("u", F.col("id").alias("v"))


def assign(docs: DataFrame, prints: bool = False) -> DataFrame:
    """(doc_id, component_id) of every document. prints: with the links of the texts' fingerprints beside those of similar sets."""
    rows = common.materialize(described(docs), "shingle-prefixes")
    found = links(docs, rows)
    edges = common.materialize(found.unionByName(print_links(rows)) if prints else found, "similar-sets")
    groups = rows.groupBy("id").agg(F.min("doc_id").alias("least"))
    if edges.isEmpty():
        named = groups.select("id", F.col("least").alias("component_id"))
    else:
        rooted = groups.join(components(edges), groups["id"] == F.col("u"), "left").select("id", "least", F.coalesce("root", "id").alias("root"))
        named = rooted.join(rooted.groupBy("root").agg(F.min("least").alias("component_id")), "root").select("id", "component_id")
    return rows.select("doc_id", "id").join(named, "id").select("doc_id", "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """One document of each component of what similar sets or near fingerprints link, as simhash.keep_one."""
    return simhash.keep_one(docs, assign(docs, prints=True))
