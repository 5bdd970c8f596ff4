"""Approximate nearest neighbours by inner product: adaptive dimension scan inside probed lists.

Vectors are rotated by one random orthogonal matrix and dealt to lists around centroids fitted on a bounded sample;
a list is stored in chunks whose rotated dimensions are scanned in column blocks. After a random rotation the first d of D
dimensions of two vectors with product s show d/D of s, within a deviation of sqrt(d/D (1 - d/D) (|q|^2 |x|^2 + s^2) / D). A candidate
that shows less than the query's k-th best so far would, by more than SIGMAS = 3 deviations, is abandoned: near copies
and unrelated vectors are judged by the same test. Survivors are scored in double precision on the original vectors, and
the best k of all chunks are kept by (score descending, vec_id).

A query scans its first list before the others, and takes the k-th best product it finds there along to all of them as its floor; so
they abandon most candidates after the first blocks and send on only what may still count. The number of lists grows as the root
of the rows; how many to probe is calibrated on the sample for TARGET recall. Every row is indexed. Chunks and the queries
of a list are both split to bounded sizes, so a list with a third of all rows is many units of work.

Defined cases: vectors that are null or zero, or hold null or non-finite components, take no part, nor do those of another length
than the most frequent one (ties: the shorter); rows that repeat a vec_id count once, with their best
score, the least of their vectors asks, and a query never meets rows of its own vec_id; a null vec_id takes no part.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import common

common.by_value(__name__)

K, STRIDE = 20, 20
#: Bounds of the fit: floats in the sample, rows in it, lists, calibration queries.
SAMPLE_FLOATS, SAMPLE_ROWS, MAX_LISTS, CALIBRATION = 1 << 21, 16_384, 1024, 256
LIST_ROWS, CHUNK_ROWS, QUERY_ROWS = 2048, 4096, 256
BLOCK_DIMS, SIGMAS, WARM, TARGET = 16, 3.0, 256, 0.985
#: Candidates that a task holds before it sends them on.
MAX_HELD = 400_000


class Index:
    """Rotation, centroids, spread of each list, lists to probe."""

    def __init__(self, rotation, centroids, spread, probes):
        self.rotation, self.centroids, self.spread, self.probes = rotation, centroids, spread, probes

    def nearest(self, x: np.ndarray) -> np.ndarray:
        return np.argmax(x @ self.centroids.T - 0.5 * (self.centroids**2).sum(1), axis=1)

    def order(self, q: np.ndarray) -> np.ndarray:
        """All lists for each query: its own, where its near copies are, then by centroid product plus what the spread may add."""
        hope = q @ self.centroids.T + np.linalg.norm(q, axis=1)[:, None] * self.spread
        hope[np.arange(len(q)), self.nearest(q)] = np.inf
        return np.argsort(-hope, axis=1, kind="stable")


def fit(sample: np.ndarray, n_lists: int, k: int = K, seed: int = 5) -> Index:
    """k-means and calibration on a bounded sample."""
    rng = np.random.default_rng(seed)
    dims = sample.shape[1]
    q, r = np.linalg.qr(rng.standard_normal((dims, dims)))
    rotation = q * np.sign(np.diag(r))
    x = sample.astype(float)
    centroids = x[rng.choice(len(x), n_lists, replace=False)].copy()
    for _ in range(10 if n_lists > 1 else 1):
        near = np.argmax(x @ centroids.T - 0.5 * (centroids**2).sum(1), axis=1)
        for c in range(n_lists):
            mine = x[near == c]
            centroids[c] = mine.mean(0) if len(mine) else x[rng.integers(len(x))]
    near = np.argmax(x @ centroids.T - 0.5 * (centroids**2).sum(1), axis=1)
    residual = ((x - centroids[near]) ** 2).sum(1)
    spread = np.sqrt(np.array([residual[near == c].mean() if (near == c).any() else 0.0 for c in range(n_lists)]) / dims)
    index = Index(rotation, centroids, spread, n_lists)
    if n_lists > 1:
        probe = rng.choice(len(x), min(CALIBRATION, len(x)), replace=False)
        products = x[probe] @ x.T
        products[np.arange(len(probe)), probe] = -np.inf
        top = np.argsort(-products, axis=1)[:, :k]
        rank = np.argsort(index.order(x[probe]), axis=1)
        needed = np.take_along_axis(rank, near[top], axis=1)
        recall = np.array([(needed <= p).mean() for p in range(n_lists)])
        index.probes = int(np.argmax(recall >= TARGET)) + 1
    return index


def vectors(table: DataFrame) -> DataFrame:
    """(vec_id, v): the rows that take part, v as doubles."""
    v = F.col("embedding").cast("array<double>")
    usable = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    return table.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v")).where(F.col("vec_id").isNotNull() & F.coalesce(usable, F.lit(False)))


def _matrix(column: pa.Array, dims: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dims)


def _dealt(rows: DataFrame, sizes: dict[int, int], most: int, key: str) -> DataFrame:
    """rows with `chunk`: each list cut by a hash of key into chunks of about `most` rows, dealt and sorted by (list, chunk)."""
    counts = rows.sparkSession.createDataFrame([(c, -(-n // most)) for c, n in sizes.items()], "list int, n_chunks int")
    cut = rows.join(F.broadcast(counts), "list").withColumn("chunk", F.pmod(F.xxhash64(key), F.col("n_chunks")).cast("int")).drop("n_chunks")
    return cut.repartition("list", "chunk").sortWithinPartitions("list", "chunk", key)


def _packed(ordered: DataFrame, dims: int, most: int, ids: str, floors: bool = False) -> DataFrame:
    """One row (list, chunk, part, ids, data) for at most `most` consecutive rows of a chunk; data holds the vectors row by row.

    With floors, also their column floor.
    """
    names = ["list", "chunk", "part", "ids", "data"] + ["floors"] * floors

    def per_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held, part = None, [], 0

        def packed():
            parts = [np.concatenate([h[i] for h in held]).tobytes() for i in range(2 + floors)]
            return pa.RecordBatch.from_arrays([*(pa.array([x], pa.int32()) for x in (*key, part)), *(pa.array([x], pa.binary()) for x in parts)], names)

        for batch in batches:
            lists, chunks = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            columns = [batch.column(2).to_numpy(), _matrix(batch.column(3), dims)] + ([batch.column(4).to_numpy()] if floors else [])
            edges = np.flatnonzero((np.diff(lists) != 0) | (np.diff(chunks) != 0)) + 1
            for s, e in zip([0, *edges.tolist()], [*edges.tolist(), len(lists)]):
                at = (int(lists[s]), int(chunks[s]))
                if held and (at != key or sum(len(h[0]) for h in held) >= most):
                    yield packed()
                    held, part = [], part + 1
                if at != key:
                    key, part = at, 0
                held.append(tuple(c[s:e] for c in columns))
        if held:
            yield packed()

    return common.map_stream(ordered.select("list", "chunk", ids, "v", *["floor"] * floors), per_task, "list int, chunk int, part int, ids binary, data binary" + ", floors binary" * floors)


def best_of(q: np.ndarray, ids: np.ndarray, score: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k best ids of each q; an id that repeats counts once, with its best score."""
    order = np.lexsort((-score, ids, q))
    q, ids, score = q[order], ids[order], score[order]
    new = np.ones(len(q), bool)
    new[1:] = (q[1:] != q[:-1]) | (ids[1:] != ids[:-1])
    q, ids, score = q[new], ids[new], score[new]
    order = np.lexsort((ids, -score, q))
    q, ids, score = q[order], ids[order], score[order]
    begin = np.flatnonzero(np.concatenate([[True], q[1:] != q[:-1]])) if len(q) else np.zeros(0, np.int64)
    rank = np.arange(len(q)) - np.repeat(begin, np.diff(np.append(begin, len(q))))
    return q[rank < k], ids[rank < k], score[rank < k]


def scan(q_ids, q, x_ids, x, rotation, k: int = K, known: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The best k of x for each q, found by the adaptive scan: (query number, vec_id, score).

    known holds for each query a score that k others reach already; what falls short of it is left out.
    """
    dims = q.shape[1]
    cuts = [*range(0, dims, BLOCK_DIMS), dims]
    rq, rx = q @ rotation, x @ rotation
    blocks = [np.ascontiguousarray(rx[:, a:b].T) for a, b in zip(cuts, cuts[1:])]

    q2, x2 = (q**2).sum(axis=1), (x**2).sum(axis=1)
    slack = 1e-9 * np.sqrt(q2 * x2.max())
    floor = np.full(len(q), -np.inf) if known is None else known.copy()
    warm = min(len(x), WARM)
    if warm > k and not np.isfinite(floor).all() and len(np.unique(x_ids)) == len(x_ids):
        # The first candidates are read in full and give each query a first k-th best.
        products = rq @ rx[:warm].T
        products[q_ids[:, None] == x_ids[None, :warm]] = -np.inf
        floor = np.maximum(floor, np.partition(products, warm - k - 1, axis=1)[:, warm - k - 1])  # own rows excluded, one spare for them

    def least(read, f, norms2):
        """What a candidate that reaches f would show at least after `read` dimensions, but for SIGMAS deviations."""
        share = read / dims
        return share * f - SIGMAS * np.sqrt(share * (1 - share) * (norms2 + f**2) / dims)

    partial = rq[:, cuts[0] : cuts[1]] @ blocks[0]
    if len(blocks) > 1:
        qi, xi = np.nonzero(partial >= least(cuts[1], floor[:, None], q2[:, None] * x2[None, :]))
        got = partial[qi, xi]
        for number in range(1, len(blocks)):
            a, b = cuts[number], cuts[number + 1]
            if len(qi) > 0.2 * partial.size:
                got = got + (rq[:, a:b] @ blocks[number])[qi, xi]
            else:
                got = got + np.einsum("ij,ij->i", rq[qi, a:b], rx[xi, a:b])
            stay = got >= (least(b, floor[qi], q2[qi] * x2[xi]) if b < dims else (floor - slack)[qi])
            qi, xi, got = qi[stay], xi[stay], got[stay]
    else:
        qi, xi = np.nonzero(partial >= (floor - slack)[:, None])
    other = q_ids[qi] != x_ids[xi]
    qi, xi = qi[other], xi[other]
    score = np.concatenate([(q[qi[s : s + 65536]] * x[xi[s : s + 65536]]).sum(axis=1) for s in range(0, len(qi), 65536)] or [np.zeros(0)])
    return best_of(qi, x_ids[xi], score, k)


def search(table: DataFrame, k: int = K, stride: int = STRIDE, list_rows: int = LIST_ROWS) -> DataFrame:
    """query_id, rank, vec_id, score for queries whose vec_id is divisible by stride, against all rows."""
    spark = table.sparkSession
    usable = vectors(table)
    lengths = usable.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").first()
    result = "query_id long, rank int, vec_id long, score double"
    if lengths is None:
        return spark.createDataFrame([], result)
    dims, n = lengths
    usable = usable.where(F.size("v") == dims)
    n_sample = min(SAMPLE_ROWS, max(1, SAMPLE_FLOATS // dims))
    sample = usable.orderBy(F.xxhash64("vec_id"), "vec_id", "v").limit(n_sample).select("v").toPandas()["v"]
    sample = np.array(sample.tolist(), float)
    index = fit(sample, max(1, min(max(n // list_rows, math.isqrt(n)), MAX_LISTS, len(sample) // 16)), k)

    def assign(batch: pa.RecordBatch) -> pa.RecordBatch:
        near = index.nearest(_matrix(batch.column(1), dims))
        return pa.RecordBatch.from_arrays([pa.array(near.astype(np.int32)), *batch.columns], ["list", "vec_id", "v"])

    assigned = common.materialize(common.map_batches(usable, assign, "list int, vec_id long, v array<double>"), "ann-lists")
    sizes = {r.list: r["count"] for r in assigned.groupBy("list").count().collect()}  # one row a list, at most MAX_LISTS
    chunks = common.materialize(_packed(_dealt(assigned, sizes, CHUNK_ROWS, "vec_id"), dims, CHUNK_ROWS, "vec_id"), "ann-chunks")

    def probe(batch: pa.RecordBatch) -> pa.RecordBatch:
        order = index.order(_matrix(batch.column(1), dims))
        held = np.cumsum(np.array([sizes.get(c, 0) for c in range(len(index.centroids))])[order], axis=1)
        # At least k candidates besides the query itself, where there are so many.
        enough = np.maximum((held < k + 1).sum(axis=1) + 1, index.probes)
        take = np.arange(order.shape[1])[None, :] < enough[:, None]
        row, rank = np.nonzero(take)
        return pa.RecordBatch.from_arrays([pa.array(order[take].astype(np.int32)), pa.array(rank.astype(np.int32)), *(c.take(pa.array(row)) for c in batch.columns)], ["list", "rank", "query_id", "v"])

    queries = usable.where(F.col("vec_id") % stride == 0).groupBy(F.col("vec_id").alias("query_id")).agg(F.min("v").alias("v"))
    probes = common.materialize(common.map_batches(queries, probe, "list int, rank int, query_id long, v array<double>"), "ann-probes")
    # A block of queries goes to every chunk of its list; both sides are blocks of bounded size.
    n_chunks = spark.createDataFrame([(c, -(-s // CHUNK_ROWS)) for c, s in sizes.items()], "list int, n_chunks int")

    def scanned(asked: DataFrame) -> DataFrame:
        """The best candidates (query_id, vec_id, score) of the probes (list, query_id, v, floor)."""
        counts = {r.list: r["count"] for r in asked.groupBy("list").count().collect()}
        if not counts:
            return spark.createDataFrame([], "query_id long, vec_id long, score double")
        batches = _packed(_dealt(asked, counts, QUERY_ROWS, "query_id"), dims, QUERY_ROWS, "query_id", floors=True)
        sent = batches.join(F.broadcast(n_chunks), "list").select("list", F.explode(F.sequence(F.lit(0), F.col("n_chunks") - 1)).alias("chunk"), F.col("ids").alias("q_ids"), F.col("data").alias("q"), "floors")
        pairs = sent.join(chunks, ["list", "chunk"]).select("q_ids", "q", "floors", "ids", "data")
        return common.map_stream(pairs, per_task, "query_id long, vec_id long, score double")

    def per_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # A query's candidates from the chunks of one task meet here, before they are sent on.
        held, n_held = [], 0

        def merged():
            return best_of(*(np.concatenate([h[i] for h in held]) for i in range(3)), k)

        def packed(best):
            return pa.RecordBatch.from_arrays([pa.array(c) for c in best], ["query_id", "vec_id", "score"])

        for batch in batches:
            for row in range(batch.num_rows):
                q_ids, q, floors, ids, x = (np.frombuffer(batch.column(c)[row].as_buffer(), d) for c, d in enumerate((np.int64, np.float64, np.float64, np.int64, np.float64)))
                qi, near, score = scan(q_ids, q.reshape(-1, dims), ids, x.reshape(-1, dims), index.rotation, k, floors)
                held.append((q_ids[qi], near, score))
                n_held += len(qi)
                if n_held > MAX_HELD:
                    held = [merged()]
                    n_held = len(held[0][0])
                    if n_held > MAX_HELD // 2:
                        yield packed(held[0])
                        held, n_held = [], 0
        if n_held:
            yield packed(merged())

    def ranked(found: DataFrame) -> DataFrame:
        """The k best of each query; a vec_id that repeats with other vectors can come from several lists."""
        once = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
        best = once.select("query_id", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")).alias("rank"), "vec_id", "score")
        return best.where(F.col("rank") <= k)

    open_floor = F.lit(float("-inf"))
    first = common.materialize(ranked(scanned(probes.where("rank = 0").withColumn("floor", open_floor))), "ann-first")
    floors = first.where(F.col("rank") == k).select("query_id", F.col("score").alias("floor"))
    others = probes.where("rank > 0").join(floors, "query_id", "left").withColumn("floor", F.coalesce("floor", open_floor))
    return ranked(first.drop("rank").unionByName(scanned(others)))
