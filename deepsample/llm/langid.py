"""Language id from bit-sliced Bloom filters over character n-grams.

One table of slots stands for the filters of all languages: bit l of a slot is language l's bit there, so the AND
of an n-gram's HASHES slots is the set of languages that contain it. An n-gram belongs to a language if its
rate there is at least SHARE of its highest rate. All n-grams of the training sample go into the filters, which tasks build and the
driver only puts together; they have a size bound (MAX_SLOTS), beyond which false positives become more frequent and no n-gram is left
out. A text's n-grams are counted for each language, a count is corrected for the filter's false positives (its fill to the
power HASHES), and the largest one decides.

Defined cases: null text, or text without a letter, is `und` with score 0; so is every text if nothing was learned.
Letters without any known n-gram get the most frequent training language with score 0. Ties go to the
language that sorts first. Rows with a null doc_id or lang never train.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .quality import held_out

common.by_value(__name__)

SIZES, HASHES, SHARE = (3, 4), 3, 0.2
#: Bound of the training sample (documents).
MAX_TRAINING = 20_000
#: Slots for each n-gram, and at most: 16 MB for each eight languages.
SLOTS_A_GRAM, MAX_SLOTS = 16, 1 << 24
_MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9)


def _letters() -> np.ndarray:
    return np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)


def grams(text: str | None) -> np.ndarray | None:
    """Hashes of the n-grams whose inner characters are letters (others read as one blank); None without a letter."""
    if not text:
        return None
    codes = np.frombuffer((" " + text.lower() + " ").encode("utf-32-le", "replace"), "<u4")
    alpha = common.worker_cache("letters", _letters)[codes]
    if not alpha.any():
        return None
    c = np.where(alpha, codes, 0).astype(np.uint64)
    out = []
    for n in SIZES:
        if len(c) >= n:
            inner = alpha[1 : len(c) - n + 2].copy()
            for k in range(2, n - 1):
                inner &= alpha[k : len(c) - n + 1 + k]
            at = np.flatnonzero(inner)
            h = np.full(len(at), n, np.uint64)
            for k in range(n):
                h = (h ^ c[at + k]) * _MIX[0]
                h ^= h >> np.uint64(29)
            out.append(h)
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def slots(h: np.ndarray, n_slots: int) -> list[np.ndarray]:
    mask = np.uint64(n_slots - 1)
    return [((h * m) >> np.uint64(24)) & mask for m in _MIX]


def n_slots(n_grams: int) -> int:
    return min(MAX_SLOTS, 1 << max(10, int(np.ceil(np.log2(SLOTS_A_GRAM * max(1, n_grams))))))


class Filters:
    """The slot table: row s holds the language bits of slot s, eight languages a byte."""

    def __init__(self, langs: list[str], table: np.ndarray, fallback: str | None):
        self.langs, self.table, self.fallback, self.n_slots = langs, table, fallback, len(table)
        fill = np.unpackbits(table, axis=1, bitorder="little", count=len(langs)).mean(0) if langs else np.zeros(0)
        self.false_rate = fill**HASHES

    @classmethod
    def of(cls, langs: list[str], hashes: np.ndarray, member: np.ndarray, fallback: str | None) -> Filters:
        """Filters of n-grams whose languages are the rows of member."""
        bits = np.packbits(member, axis=1, bitorder="little")
        table = np.zeros((n_slots(len(hashes)), bits.shape[1]), np.uint8)
        for at in slots(hashes, len(table)):
            np.bitwise_or.at(table, at, bits)
        return cls(langs, table, fallback)

    def predict(self, text: str | None) -> tuple[str, float]:
        h = grams(text)
        if h is None or not self.langs:
            return "und", 0.0
        a, b, c = slots(h, self.n_slots)
        sets = self.table[a] & self.table[b] & self.table[c]
        if sets.shape[1] == 1:
            found = np.bincount(sets[:, 0], minlength=256) @ np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little")[:, : len(self.langs)].astype(np.int64)
        else:
            found = np.unpackbits(sets, axis=1, bitorder="little", count=len(self.langs)).sum(0, dtype=np.int64)
        true = np.maximum((found - len(h) * self.false_rate) / (1 - self.false_rate + 1e-12), 0)
        best = int(np.argmax(true))
        if true[best] <= 0:
            return self.fallback, 0.0
        return self.langs[best], float(true[best] / true.sum())


def train(docs: DataFrame, max_training: int = MAX_TRAINING) -> Filters:
    """Count n-grams over at most max_training labelled documents outside the held-out fold, taken by the hash of their id."""
    usable = docs.where(F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & ~held_out("doc_id"))
    chosen = usable.select(F.col("doc_id").alias("__id")).distinct().orderBy(F.xxhash64("__id"), "__id").limit(max_training)
    # Bounded by max_training, so safe to broadcast.
    rows = usable.join(F.broadcast(chosen), F.col("doc_id") == F.col("__id"), "left_semi").select(F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"))

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        by_lang: dict[str, list[np.ndarray]] = {}
        for lang, text in zip(*(c.to_pylist() for c in batch.columns)):
            h = grams(text)
            by_lang.setdefault(lang, []).append(np.zeros(0, np.uint64) if h is None else h)
        langs, keys, counts = [], [], []
        for lang, parts in by_lang.items():
            h, n = np.unique(np.concatenate(parts), return_counts=True)
            langs.append(np.full(len(h), lang, object))
            keys.append(h.view(np.int64))
            counts.append(n)
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(langs), pa.string()), pa.array(np.concatenate(keys)), pa.array(np.concatenate(counts).astype(np.int64))], ["lang", "h", "n"])

    counts = common.materialize(common.map_batches(rows, per_batch, "lang string, h long, n long").groupBy("lang", "h").agg(F.sum("n").alias("n")), "gram-counts")
    totals = {r.lang: r.total for r in counts.groupBy("lang").agg(F.sum("n").alias("total")).collect()}
    langs = sorted(totals)
    if not langs:
        return Filters([], np.zeros((1, 0), np.uint8), None)
    # One row a language on the small side; an n-gram's rows are at most as many.
    known = docs.sparkSession.createDataFrame([(g, i, float(totals[g])) for i, g in enumerate(langs)], "lang string, number int, total double")
    rates = counts.join(F.broadcast(known), "lang").groupBy("h").agg(F.collect_list(F.struct("number", (F.col("n") / F.col("total")).alias("rate"))).alias("by"))
    best = F.array_max(F.col("by")["rate"])
    grams_of = rates.select("h", F.filter("by", lambda x: x["rate"] >= SHARE * best)["number"].alias("numbers")).where(F.size("numbers") > 0)
    size, width = n_slots(counts.select("h").distinct().count()), -(-len(langs) // 8)

    def words(batch: pa.RecordBatch) -> pa.RecordBatch:
        lists = batch.column(1)
        n, numbers = lists.value_lengths().to_numpy(), lists.flatten().to_numpy()
        h = np.repeat(batch.column(0).to_numpy().view(np.uint64), n)
        keys, bits = [], []
        for at in slots(h, size):  # eight slots of eight languages are a word
            keys.append((at >> np.uint64(3)).astype(np.int64) * width + numbers // 8)
            bits.append(np.uint64(1) << ((at & np.uint64(7)) * np.uint64(8) + (numbers % 8).astype(np.uint64)))
        key, value = np.concatenate(keys), np.concatenate(bits)
        order = np.argsort(key, kind="stable")
        key, first = np.unique(key[order], return_index=True)
        return pa.RecordBatch.from_arrays([pa.array(key), pa.array(np.bitwise_or.reduceat(value[order], first).view(np.int64))], ["word", "bits"])

    got = common.map_batches(grams_of, words, "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).toArrow()
    flat = np.zeros(size // 8 * width, "<u8")
    flat[got.column("word").to_numpy()] = got.column("bits").to_numpy().view(np.uint64)
    table = np.ascontiguousarray(flat.view(np.uint8).reshape(size // 8, width, 8).transpose(0, 2, 1).reshape(size, width))
    common.discard(counts)
    return Filters(langs, table, max(langs, key=lambda g: (totals[g], g)))


def predict(docs: DataFrame, filters: Filters) -> DataFrame:
    """doc_id, held_out, lang_pred, score of every row of docs."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out("doc_id").alias("held_out"), F.col("text").cast("string").alias("text"))
    # At most MAX_SLOTS for each eight languages. Plain values are sent, as executors may lack this package.
    sent = docs.sparkSession.sparkContext.broadcast(vars(filters))

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        known = Filters.__new__(Filters)
        vars(known).update(sent.value)
        got = [known.predict(t) for t in batch.column(2).to_pylist()]
        return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    return common.map_batches(rows, per_batch, "doc_id long, held_out boolean, lang_pred string, score double")
