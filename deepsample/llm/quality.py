"""Quality classifier: Bradley-Terry scores learned from preference pairs, cut at a score quantile.

Every document has a vector of text statistics x. A pair (i, j) with label(i)=1 and label(j)=0 says that i
is preferred to j; the model maximises sum log sigmoid(w . (x_i - x_j)) over all pairs of all training rows. The threshold on w . x is the quantile
of the training scores that leaves the share of label-1 rows above it, and scores are mapped to (0, 1) so that
the threshold lands on `CUT`.

Up to `MAX_LABELLED` training rows are fitted by the driver, pair by pair in blocks; more stay in tasks. There a step takes two passes: one
counts the scores of either class on a fine grid, from which the sums over a row's pairs are convolutions of the two counts, and one adds up
gradient and curvature of all rows by those sums. Only the grid's linear interpolation parts both ways (some 1e-6 of a sum).
The quantile is an exact order statistic of all scores.

Defined cases: a null or empty text has all-zero statistics and is scored like any other; without label-0
(label-1) training rows there are no pairs and every score is 1 (0); without any labels every score is 1,
as nothing is known against a document. Rows with a null label or doc_id never train. Repeated rows are scored alike,
and train once; every text of a doc_id trains, once for each label.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

common.by_value(__name__)

#: Score from which a document is predicted good.
CUT = 0.7
#: Training rows that the driver fits itself; more are fitted in tasks. All rows and all their pairs count either way.
MAX_LABELLED = 10_000
RIDGE, PAIR_BLOCK = 1e-3, 1 << 21
#: Newton steps at most, and the change of a weight that ends them.
STEPS, SETTLED = 12, 1e-4
#: Grid of scores: steps in a unit, points at most; points of the coarser grid of the curvature; bins of a search for an order statistic.
FINE, MAX_POINTS, COARSE_POINTS, BINS = 256, 1 << 16, 128, 4096


def _byte_classes() -> np.ndarray:
    """One class for lower case, upper case, digits, blank, line end, other controls, non-ASCII; one for each ASCII sign."""
    cls = np.zeros(256, np.uint8)
    cls[ord("A") : ord("Z") + 1], cls[ord("0") : ord("9") + 1] = 1, 2
    cls[:33], cls[ord(" ")], cls[ord("\n")], cls[128:] = 5, 3, 4, 6
    signs = [b for b in range(33, 127) if not chr(b).isalnum()]
    cls[signs] = np.arange(7, 7 + len(signs))
    return cls


N_SIGNS = 32
N_CLASS = 7 + N_SIGNS
#: Coarse classes of neighbours: the seven above and "a sign".
N_COARSE = 8
N_FEATURES = N_CLASS + N_COARSE * N_COARSE + 6


def features(text: bytes | None) -> np.ndarray:
    """Square roots of class and class-pair shares, and six summary statistics of words and lines."""
    out = np.zeros(N_FEATURES)
    if not text:
        return out
    classes = common.worker_cache("quality_classes", _byte_classes)
    c = classes[np.frombuffer(text, np.uint8)]
    out[:N_CLASS] = np.sqrt(np.bincount(c, minlength=N_CLASS) / len(c))
    coarse = np.minimum(c, N_COARSE - 1)
    if len(c) > 1:
        pairs = coarse[:-1] * np.uint8(N_COARSE) + coarse[1:]
        out[N_CLASS : N_CLASS + N_COARSE**2] = np.sqrt(np.bincount(pairs, minlength=N_COARSE**2) / len(pairs))
    blank = (coarse == 3) | (coarse == 4) | (coarse == 5)
    words = np.count_nonzero(~blank[1:] & blank[:-1]) + int(not blank[0])
    lines = np.count_nonzero(c == 4) + 1
    letters = np.count_nonzero((c <= 1) | (c == 6))
    out[-6:] = (
        np.log1p(len(c)) / 10,
        np.log1p(words) / 10,
        np.log1p(len(c) / lines) / 10,
        len(c) / max(words, 1) / 20,
        letters / len(c),
        np.count_nonzero(c >= 7) / max(words, 1),
    )
    return out


class Model:
    """What scoring needs: weights over standardised statistics, threshold and slope."""

    def __init__(self, mean, scale, weights, threshold, slope, constant=None):
        self.mean, self.scale, self.weights, self.threshold, self.slope, self.constant = mean, scale, weights, threshold, slope, constant

    def standard(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.mean) / self.scale, -8, 8)

    def raw(self, x: np.ndarray) -> np.ndarray:
        return (self.standard(x) * self.weights).sum(1)  # row by row, so that equal rows score alike in any batch

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(x), self.constant)
        z = self.slope * (self.raw(x) - self.threshold) + np.log(CUT / (1 - CUT))
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def slopes(good: np.ndarray, bad: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Gradient and curvature of the mean log likelihood over all pairs (row of good, row of bad).

    Both need only sums over the pairs of a row and one product, so pairs are never spread over the features.
    """
    a, b = good @ w, bad @ w
    grad, curve, column = np.zeros(len(w)), np.zeros((len(w), len(w))), np.zeros(len(b))
    step = max(1, PAIR_BLOCK // len(b))
    for s in range(0, len(a), step):
        x = good[s : s + step]
        p = 1 / (1 + np.exp(np.clip(a[s : s + step, None] - b, -40, 40)))  # chance that the bad one wins
        grad += x.T @ p.sum(1) - bad.T @ p.sum(0)
        q = p * (1 - p)
        column += q.sum(0)
        cross = x.T @ (q @ bad)
        curve += (x * q.sum(1)[:, None]).T @ x - cross - cross.T
    curve += (bad * column[:, None]).T @ bad
    return grad / (len(a) * len(b)), curve / (len(a) * len(b))


def fit(x: np.ndarray, y: np.ndarray) -> Model:
    """Newton steps on the pairwise logistic loss with a small ridge."""
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    mean, scale = (x.mean(0), x.std(0) + 1e-3) if len(x) else (np.zeros(N_FEATURES), np.ones(N_FEATURES))
    if not len(good) or not len(bad):
        return Model(mean, scale, np.zeros(N_FEATURES), 0.0, 1.0, constant=0.0 if len(bad) else 1.0)
    z = np.clip((x - mean) / scale, -8, 8)
    w = np.zeros(z.shape[1])
    for _ in range(STEPS):
        w, settled = stepped(w, *slopes(z[good], z[bad], w))
        if settled:
            break
    s = z @ w
    threshold = float(np.quantile(s, len(bad) / len(x), method="midpoint"))
    gap = max(float(s[good].mean() - s[bad].mean()), 1e-6)
    return Model(mean, scale, w, threshold, 8.0 / gap)


def stepped(w: np.ndarray, grad: np.ndarray, curve: np.ndarray) -> tuple[np.ndarray, bool]:
    """The weights after a damped Newton step, and whether they have settled."""
    step = np.linalg.solve(curve + RIDGE * np.eye(len(w)), grad - RIDGE * w)
    return w + step * min(1.0, 2.0 / (np.abs(step).max() + 1e-12)), bool(np.abs(step).max() < SETTLED)


def _training(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """Labels and statistics of a batch (y, x)."""
    x = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.float32).astype(float)
    return batch.column(0).to_numpy(), x.reshape(batch.num_rows, N_FEATURES)


def _sum_of(rows: DataFrame, part) -> np.ndarray:
    """The sum of part(y, x), a vector of one length, over the batches of all rows: added up in tasks, then in a few more, then here."""

    def adder(vectors):
        def per_task(batches):
            total = None
            for batch in batches:
                for v in vectors(batch):
                    total = v if total is None else total + v
            if total is not None:
                yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], ["v"])
            common.release_memory()

        return per_task

    parts = common.map_stream(rows, adder(lambda batch: [part(*_training(batch))] if batch.num_rows else []), "v binary")
    few = common.map_stream(parts.repartition(4), adder(lambda batch: (np.frombuffer(v) for v in batch.column(0).to_pylist())), "v binary")
    return sum(np.frombuffer(r.v) for r in few.collect())


def _shares(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Grid points below places on a grid, and how far each place lies towards the next."""
    low = np.floor(at)
    return low.astype(np.int64), at - low


def _counts(rows: DataFrame, model: Model, fine: float) -> tuple[int, np.ndarray, np.ndarray]:
    """First grid point, and good and bad rows at each point from there; a row between two points counts for both by its distance."""
    unit = 1 << 20

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        y, x = _training(batch)
        low, share = _shares(model.raw(x) * fine)
        upper = np.rint(share * unit).astype(np.int64)  # whole numbers, so that the order of adding does not matter
        return pa.RecordBatch.from_arrays([pa.array(np.r_[low, low + 1]), pa.array(np.r_[y, y]), pa.array(np.r_[unit - upper, upper])], ["at", "y", "c"])

    seen = common.map_batches(rows, per_batch, "at long, y int, c long")
    got = seen.groupBy("at").agg(*[F.sum(F.when(F.col("y") == y, F.col("c")).otherwise(0)).alias(name) for name, y in (("good", 1), ("bad", 0))]).toArrow()
    at = got.column("at").to_numpy()
    first, out = int(at.min()), np.zeros((2, int(at.max() - at.min()) + 1))
    for row, name in zip(out, ("good", "bad")):
        row[at - first] = got.column(name).to_numpy() / unit
    return first, out[0], out[1]


def _met(counts: np.ndarray, kernel) -> np.ndarray:
    """For each grid point u: the sum over points v of counts[v] * kernel(v - u), by one convolution."""
    n = len(counts)
    size = 1 << (3 * n).bit_length()
    k = np.zeros(size)
    k[: 2 * n - 1] = kernel(np.arange(n - 1, -n, -1))
    return np.fft.irfft(np.fft.rfft(counts, size) * np.fft.rfft(k), size)[n - 1 : 2 * n - 1]


def _sigmoid(d: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(d, -40, 40)))


def _curving(d: np.ndarray) -> np.ndarray:
    return _sigmoid(d) * _sigmoid(-d)


def slopes_of(rows: DataFrame, model: Model) -> tuple[np.ndarray, np.ndarray]:
    """slopes() of all pairs of rows (y, x) at the model's weights, from grids of scores.

    The gradient takes the fine grid. The curvature, which only guides the steps, takes a coarser one throughout, so that it stays
    a sum of squares over pairs.
    """
    fine = min(FINE, (MAX_POINTS - 2) / (16 * np.abs(model.weights).sum() + 1e-9))
    first, good, bad = _counts(rows, model, fine)
    # Chances that the bad one wins, summed over all pairs of a good row, and of a bad row.
    lost = _met(bad, lambda d: _sigmoid(d / fine)), _met(good[::-1], lambda d: _sigmoid(d / fine))[::-1]
    every = max(1, int(fine / 2), -(-len(good) // (COARSE_POINTS - 2)))
    start = first // every
    width = (first + len(good) - 1) // every - start + 2
    low, share = _shares((first + np.arange(len(good))) / every)
    few = [np.bincount(low - start, c * (1 - share), width) + np.bincount(low - start + 1, c * share, width) for c in (good, bad)]
    bend = _curving((np.arange(width) - np.arange(width)[:, None]) * every / fine)
    weight = bend @ few[1], bend @ few[0]
    n_cells = width * N_FEATURES

    def part(y: np.ndarray, x: np.ndarray) -> np.ndarray:
        z, s = model.standard(x), model.raw(x)
        at, share = _shares(s * fine)
        p = np.where(y == 1, 1, -1) * _between(lost, y, at - first, share)
        cell, share = _shares(s * fine / every)
        q = _between(weight, y, cell - start, share)
        spread = np.zeros((2, width, len(s)))
        row = np.arange(len(s))
        spread[1 - y, cell - start, row] = 1 - share
        spread[1 - y, cell - start + 1, row] = share
        return np.concatenate([p @ z, ((z * q[:, None]).T @ z).ravel(), (spread @ z).ravel()])

    got = _sum_of(rows, part)
    grad, curve, cells = np.split(got, [N_FEATURES, N_FEATURES + N_FEATURES**2])
    x_good, x_bad = cells[:n_cells].reshape(width, -1), cells[n_cells:].reshape(width, -1)
    cross = x_good.T @ (bend @ x_bad)
    pairs = good.sum() * bad.sum()
    return grad / pairs, (curve.reshape(N_FEATURES, -1) - cross - cross.T) / pairs


def _between(tables: tuple[np.ndarray, np.ndarray], y: np.ndarray, low: np.ndarray, share: np.ndarray) -> np.ndarray:
    """Values between grid points, from the first table for good rows and from the second for bad ones."""
    out = np.zeros(len(y))
    for table, here in zip(tables, (y == 1, y == 0)):
        at, f = low[here], share[here]
        out[here] = table[at] * (1 - f) + table[np.minimum(at + 1, len(table) - 1)] * f
    return out


def nth(scores: DataFrame, rank: int) -> float:
    """The value of column s that rank others precede in ascending order, by counts in ever finer bins."""
    low, high = scores.agg(F.min("s"), F.max("s")).first()
    while low < high:
        width = (high - low) / BINS
        b = F.least(F.lit(BINS - 1), F.floor((F.col("s") - low) / width)) if width > 0 else F.col("s")
        for r in scores.where(F.col("s").between(low, high)).groupBy(b.alias("b")).agg(F.count(F.lit(1)).alias("c"), F.min("s").alias("low"), F.max("s").alias("high")).orderBy("b").collect():
            if rank < r.c:
                break
            rank -= r.c
        low, high = (r.low, r.low) if rank == 0 else (r.high, r.high) if rank == r.c - 1 else (r.low, r.high)
    return low


def fit_in_tasks(rows: DataFrame, n_good: int, n_bad: int) -> Model:
    """fit() over rows (y, x) of both classes that stay where they are."""
    n = n_good + n_bad
    mean, square = np.split(_sum_of(rows, lambda y, x: np.concatenate([x.sum(0), (x * x).sum(0)])) / n, 2)
    model = Model(mean, np.sqrt(np.maximum(square - mean**2, 0)) + 1e-3, np.zeros(N_FEATURES), 0.0, 1.0)
    for _ in range(STEPS):
        w, settled = stepped(model.weights, *slopes_of(rows, model))
        # The last digits hang on the order of adding.
        model = Model(model.mean, model.scale, np.round(w, 9), 0.0, 1.0)
        if settled:
            break

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array(model.raw(_training(batch)[1]))], ["y", "s"])

    scores = common.map_batches(rows, per_batch, "y int, s double")
    place = n_bad / n * (n - 1)
    under, over = (nth(scores, int(f(place))) for f in (np.floor, np.ceil))
    of_good, of_bad = scores.agg(F.avg(F.when(F.col("y") == 1, F.col("s"))), F.avg(F.when(F.col("y") == 0, F.col("s")))).first()
    return Model(model.mean, model.scale, model.weights, (under + over) / 2, 8.0 / max(of_good - of_bad, 1e-6))


def held_out(doc_id) -> F.Column:
    return F.coalesce(F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(y, x): the statistics of every labelled text outside the held-out fold, once for each doc_id, label and text.

    Texts become statistics before they meet their labels, so that only those move.
    """
    usable = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1) & ~held_out("doc_id"))
    chosen = usable.select(F.col("doc_id").cast("long").alias("id"), F.col("quality").cast("int").alias("y")).distinct()
    text = F.col("text").cast("string")
    texts = docs.where(F.col("doc_id").isNotNull() & ~held_out("doc_id")).select(F.col("doc_id").cast("long").alias("id"), F.xxhash64(text).alias("t"), text.alias("text"))

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        x = [features(t).astype(np.float32).tobytes() for t in common.texts_as_bytes(batch.column(2))]
        return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(x, pa.binary())], ["id", "t", "x"])

    found = common.map_batches(texts, per_batch, "id long, t long, x binary").dropDuplicates(["id", "t"])
    return found.join(chosen, "id").select("y", "x")


def train(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> Model:
    """Fit on all training_rows: up to max_labelled of them here, more in tasks."""
    rows = common.materialize(training_rows(docs, labels), "quality-statistics")
    n_good, n_bad = rows.agg(F.count_if(F.col("y") == 1), F.count_if(F.col("y") == 0)).first()
    if n_good + n_bad > max_labelled and n_good and n_bad:
        model = fit_in_tasks(rows, n_good, n_bad)
    elif n_good and n_bad:
        got = sorted((r.y, bytes(r.x)) for r in rows.collect())
        x = np.array([np.frombuffer(x, np.float32) for _, x in got], float)
        model = fit(x, np.array([y for y, _ in got]))
    else:  # no pairs; the statistics say nothing
        y = np.array([0] if n_bad else [1] if n_good else [], int)
        model = fit(np.zeros((len(y), N_FEATURES)), y)
    common.discard(rows)
    return model


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of docs."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out("doc_id").alias("held_out"), F.col("text").cast("string").alias("text"))

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        s = model.score(np.array([features(t) for t in common.texts_as_bytes(batch.column(2))]))
        return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(s, pa.float64()), pa.array((s >= CUT).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return common.map_batches(rows, per_batch, "doc_id long, held_out boolean, score double, predicted int")


def keep_good(docs: DataFrame, model: Model) -> DataFrame:
    """The rows of docs that the model predicts good, with all their columns; no join, one pass."""
    schema, at = common.without_nulls(docs.schema), docs.columns.index("text")

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        s = model.score(np.array([features(t) for t in common.texts_as_bytes(batch.column(at))]))
        return batch.filter(pa.array(s >= CUT))

    return common.map_batches(docs, per_batch, schema)
