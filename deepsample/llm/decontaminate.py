"""Benchmark decontamination by greedy string tiling.

Texts are lower-cased and read as runs of letters, marks and digits; in scripts that write no blanks each character is a
token. Windows of MIN_TILE tokens are seeds. An item is indexed by its rarer seeds only: its most frequent ones are left out as
long as together they cover less than MIN_COVERAGE of its tokens, so a text that shares none of the others cannot be
contaminated, and a template that many items share makes no candidates. One pass over the documents tests their seeds
against a Bloom filter of bounded size; the few texts that pass are joined with the index by seed, each different text once.

A candidate pair is tiled: the longest match of tokens not yet marked is found with running Karp-Rabin hashes, all matches
of that length are marked in the order of their places, and the next shorter length is sought, until none of
MIN_TILE tokens is left. Memory is linear in the two texts, whatever they repeat. Coverage is the marked share of the
item's tokens, so passages count in any order; a document is contaminated by items with coverage of at least MIN_COVERAGE.

Defined cases: null and empty texts contain nothing; an item without tokens matches nothing, one of fewer than MIN_TILE
tokens is looked for as a whole; equal items with different ids are all reported, equal rows of the benchmark once;
rows of documents that repeat are each reported.
"""

from __future__ import annotations

import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from . import common

common.by_value(__name__)

MIN_TILE, MIN_COVERAGE = 5, 0.5
#: Bits of the filter: for each seed, and at most (16 MB); tests of a seed.
BITS_A_SEED, MAX_BITS, TESTS = 32, 1 << 27, 5
#: Rows and characters of benchmark tables up to which they are broadcast; larger ones are shuffled.
SMALL_ROWS, SMALL_CHARS = 500_000, 8 << 20
#: Items that meet a text at once, and characters that are read at once.
ITEMS_AT_ONCE, SLICE = 64, 1 << 20
_BASE, _MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
GAP, WORD, SINGLE = range(3)
# Code points of scripts without blanks between words (Thai, Lao, Burmese, Khmer, kana, Han).
UNSPACED = [(0x0E00, 0x0EFF), (0x1000, 0x109F), (0x1780, 0x17FF), (0x3040, 0x30FF), (0x3400, 0x4DBF), (0x4E00, 0x9FFF), (0xF900, 0xFAFF), (0x20000, 0x3134F)]


def _kinds() -> np.ndarray:
    kinds = np.fromiter((WORD if chr(c).isalnum() or unicodedata.category(chr(c))[0] == "M" else GAP for c in range(0x110000)), np.uint8, 0x110000)
    for low, high in UNSPACED:
        kinds[low : high + 1] *= SINGLE
    return kinds


def _slices(low: str) -> Iterator[tuple[str, np.ndarray, np.ndarray, np.ndarray]]:
    """(part, code points, token starts, token ends) of parts cut at white space."""
    kinds, blank = common.worker_cache("token_kinds", _kinds), common.worker_cache("blank", lambda: re.compile(r"\s"))
    at = 0
    while at < len(low):
        cut = blank.search(low, at + SLICE) if at + SLICE < len(low) else None
        part, at = low[at : cut.start() if cut else len(low)], cut.start() if cut else len(low)
        codes = np.frombuffer(part.encode("utf-32-le", "surrogatepass"), "<u4")
        kind = kinds[codes]
        before = np.concatenate([[np.uint8(GAP)], kind])
        after = np.concatenate([kind, [np.uint8(GAP)]])
        starts = np.flatnonzero((kind == SINGLE) | ((kind == WORD) & (before[:-1] != WORD)))
        ends = np.flatnonzero((kind == SINGLE) | ((kind == WORD) & (after[1:] != WORD))) + 1
        yield part, codes, starts, ends


def tokens(text: str | None) -> list[str]:
    return [part[s:e] for part, _, starts, ends in _slices((text or "").lower()) for s, e in zip(starts.tolist(), ends.tolist())]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """At least n + 1 powers of the base and of its inverse modulo 2^64, kept for each process."""
    kept = common.worker_cache("base_powers", dict)
    if len(kept.get("up", ())) <= n:
        size = 1 << max(12, n.bit_length())
        for name, base in (("up", int(_BASE)), ("down", pow(int(_BASE), -1, 1 << 64))):
            kept[name] = np.cumprod(np.concatenate([[np.uint64(1)], np.full(size, np.uint64(base))]))
    return kept["up"], kept["down"]


def token_hashes(text: str | None) -> np.ndarray:
    """A 64-bit hash of each token."""
    out = [np.zeros(0, np.uint64)]
    for _, codes, starts, ends in _slices((text or "").lower()):
        up, down = _powers(len(codes))
        sums = np.zeros(len(codes) + 1, np.uint64)
        np.cumsum((codes + np.uint64(1)) * up[: len(codes)], out=sums[1:])
        h = (sums[ends] - sums[starts]) * down[starts]
        h ^= h >> np.uint64(31)
        h *= _MIX
        out.append(h ^ (h >> np.uint64(29)))
    return np.concatenate(out)


def windows(h: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all windows of k token hashes."""
    n = len(h) - k + 1
    w = np.full(max(n, 0), np.uint64(k))
    for j in range(k if n > 0 else 0):
        w = w * _BASE + h[j : j + n]
    w ^= w >> np.uint64(32)
    w *= _MIX
    return w ^ (w >> np.uint64(29))


# tiling -----------------------------------------------------------------------------------------------------------
class _Runs:
    """Running hashes of a sequence of token numbers; windows that hold a blocked token do not count."""

    def __init__(self, ids: np.ndarray):
        up, self.down = _powers(len(ids))
        mixed = (ids.astype(np.uint64) + np.uint64(1)) * _MIX
        mixed ^= mixed >> np.uint64(29)
        self.sums = np.concatenate([[np.uint64(0)], np.cumsum(mixed * up[: len(ids)])])
        self.blocked = ids < 0

    def at(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Places of the free windows of n tokens, and their hashes."""
        taken = np.concatenate([[0], np.cumsum(self.blocked)])
        places = np.flatnonzero(taken[n:] == taken[:-n])
        return places, (self.sums[places + n] - self.sums[places]) * self.down[places]


def tiled(doc: np.ndarray, item: np.ndarray, k: int) -> int:
    """Tokens of item that greedy tiling marks; equal tokens have equal numbers, and negative ones match nothing."""
    left, right = _Runs(doc), _Runs(item)

    def shared(n: int):
        places, h = right.at(n)
        if not len(places):
            return None
        order = np.argsort(h, kind="stable")
        places, h = places[order], h[order]
        at, g = left.at(n)
        begin = np.searchsorted(h, g)
        hit = h[np.minimum(begin, len(h) - 1)] == g
        return (at[hit], begin[hit], places, h) if hit.any() else None

    marked, most = 0, min(len(doc), len(item))
    while most >= k and marked < len(item):
        # The greatest length with a match: at the upper end at first, where an item is held whole.
        low, high, found = k - 1, most, None
        tried = most
        while low < high:
            got = shared(tried)
            if got is not None:
                low, found = tried, got
            else:
                high = tried - 1
            tried = (low + high + 1) // 2
        if found is None:
            break
        n, (at, begin, places, h) = low, found
        most, free, next_one = n - 1, {}, 0
        for a, b in zip(at.tolist(), begin.tolist()):
            if a < next_one:
                continue
            if b not in free:  # places of this window in the item, in order
                free[b] = places[b : np.searchsorted(h, h[b], "right")].tolist()[::-1]
            here, odd = free[b], []
            while here:
                p = here.pop()
                if right.blocked[p : p + n].any():
                    continue
                if (doc[a : a + n] == item[p : p + n]).all():  # hashes only propose
                    left.blocked[a : a + n] = right.blocked[p : p + n] = True
                    marked += n
                    next_one = a + n
                    break
                odd.append(p)
            here.extend(reversed(odd))
    return marked


def coverage(doc: list[str], item: list[str]) -> float:
    """The share of the item's tokens that tiling marks, or 0.0 if that is less than MIN_COVERAGE."""
    if not item:
        return 0.0
    number: dict[str, int] = {}
    goal = np.array([number.setdefault(w, len(number)) for w in item], np.int64)
    get = number.get
    text = np.array([get(w, -1) for w in doc], np.int64)
    k = min(MIN_TILE, len(goal))
    (at, g), (places, h) = (_Runs(x).at(k) if len(x) >= k else (np.zeros(0, np.int64), np.zeros(0, np.uint64)) for x in (text, goal))
    # No tile reaches beyond the places that shared seeds cover, in either text.
    covered = np.zeros(len(goal) + 1, np.int64)
    hit = places[np.isin(h, g)]
    np.add.at(covered, hit, 1)
    np.add.at(covered, hit + k, -1)
    if (np.cumsum(covered)[:-1] > 0).sum() < MIN_COVERAGE * len(goal):
        return 0.0
    use = np.zeros(len(text) + 1, np.int64)
    hit = at[np.isin(g, h)]
    np.add.at(use, hit, 1)
    np.add.at(use, hit + k, -1)
    inside = np.cumsum(use)[:-1] > 0
    # Between stretches one token that matches nothing stays.
    stay = inside | np.concatenate([[False], inside[:-1]])
    share = tiled(np.where(inside, text, -1)[stay], goal, k) / len(goal)
    return share if share >= MIN_COVERAGE else 0.0


# tables -----------------------------------------------------------------------------------------------------------
def _strings(batch: pa.RecordBatch, at: int) -> list:
    return batch.column(at).to_pylist()


class Index:
    """Of a benchmark: ids (item, item_id), texts (item, text), seeds (h, item), lengths of seeds, and the filter's words.

    Only the filter, of bounded size, goes through the driver.
    """

    def __init__(self, benchmark: DataFrame):
        rows = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("text is not null")
        named = rows.withColumn("item", F.xxhash64("text"))
        self.ids = named.select("item", "item_id").distinct()
        self.texts = named.select("item", "text").dropDuplicates(["item"])

        def seeds_of(batch: pa.RecordBatch) -> pa.RecordBatch:
            item, h = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for key, text in zip(_strings(batch, 0), _strings(batch, 1)):
                t = token_hashes(text)
                if len(t):
                    h.append(np.unique(windows(t, min(MIN_TILE, len(t)))).view(np.int64))
                    item.append(np.full(len(h[-1]), key))
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(item)), pa.array(np.concatenate(h))], ["item", "h"])

        every = common.materialize(common.map_batches(self.texts, seeds_of, "item long, h long"), "benchmark-seeds")
        # One item's seeds: no more than its tokens.
        often = every.join(every.groupBy("h").agg(F.count(F.lit(1)).alias("n")), "h").groupBy("item").agg(F.collect_list(F.struct("h", "n")).alias("seeds"))

        def rare(batch: pa.RecordBatch) -> pa.RecordBatch:
            item, k, h = [], [], []
            for key, text, seeds in zip(*(_strings(batch, i) for i in range(3))):
                t = token_hashes(text)
                keep = rarer(t, {s["h"]: s["n"] for s in seeds})
                item += [key] * len(keep)
                k += [min(MIN_TILE, len(t))] * len(keep)
                h += keep
            return pa.RecordBatch.from_arrays([pa.array(h, pa.int64()), pa.array(item, pa.int64()), pa.array(k, pa.int32())], ["h", "item", "k"])

        index = common.materialize(common.map_batches(self.texts.join(often, "item").select("item", "text", "seeds"), rare, "h long, item long, k int"), "benchmark-index")
        self.seeds = index.select("h", "item")
        self.n_seeds, lengths = index.agg(F.count(F.lit(1)), F.collect_set("k")).first()
        self.lengths = sorted(lengths)  # MIN_TILE values at most
        self.chars = self.texts.agg(F.sum(F.length("text"))).first()[0] or 0
        common.discard(every)
        bits = min(MAX_BITS, 1 << max(10, int(np.ceil(np.log2(BITS_A_SEED * max(1, self.n_seeds))))))

        def words(batch: pa.RecordBatch) -> pa.RecordBatch:
            h = batch.column(0).to_numpy().view(np.uint64)
            at = np.unique(np.concatenate([slot(h, j, bits) for j in range(TESTS)]))
            word, first = np.unique(at >> np.uint64(6), return_index=True)
            value = np.bitwise_or.reduceat(np.uint64(1) << (at & np.uint64(63)), first) if len(at) else at
            return pa.RecordBatch.from_arrays([pa.array(word.view(np.int64)), pa.array(value.view(np.int64))], ["word", "bits"])

        got = common.map_batches(self.seeds.select("h"), words, "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).toArrow()
        self.filter = np.zeros(bits // 64, np.uint64)
        self.filter[got.column("word").to_numpy()] = got.column("bits").to_numpy().view(np.uint64)


def rarer(t: np.ndarray, count: dict[int, int]) -> list[int]:
    """The seeds of an item by which it is indexed: without the most frequent ones, which cover less than MIN_COVERAGE."""
    k = min(MIN_TILE, len(t))
    w = windows(t, k).view(np.int64)
    n = np.array([count[x] for x in w.tolist()])
    covered, used, out = np.zeros(len(t), bool), 0, set()
    order = np.lexsort((np.arange(len(w)), w, -n))
    edges = np.flatnonzero(np.concatenate([[True], np.diff(w[order]) != 0, [True]]))
    for s, e in zip(edges[:-1], edges[1:]):
        if n[order[s]] <= 1:
            break
        for p in order[s:e]:
            used += k - int(covered[p : p + k].sum())
            covered[p : p + k] = True
        if used >= MIN_COVERAGE * len(t):
            break
        out.add(int(w[order[s]]))
    return sorted(set(w.tolist()) - out)


def slot(h: np.ndarray, number: int, bits: int) -> np.ndarray:
    h = (h ^ np.uint64(number)) * (_BASE + np.uint64(2 * number))
    return (h >> np.uint64(20)) & np.uint64(bits - 1)


def seen(h: np.ndarray, words: np.ndarray) -> np.ndarray:
    """Those of the hashes that the filter holds."""
    for number in range(TESTS):
        at = slot(h, number, 64 * len(words))
        h = h[(words[at >> np.uint64(6)] >> (at & np.uint64(63))) & np.uint64(1) == 1]
    return h


def _suspects(docs: DataFrame, index: Index, hit: bool) -> DataFrame:
    """The rows of docs with (hit, and then with their seeds as __hits) or without seeds that the filter holds."""
    at, schema = docs.columns.index("text"), common.without_nulls(docs.schema)
    if hit:
        schema = T.StructType([*schema, T.StructField("__hits", T.ArrayType(T.LongType()))])
    sent, lengths = docs.sparkSession.sparkContext.broadcast(index.filter), index.lengths

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        found = []
        for text in _strings(batch, at):
            t = token_hashes(text)
            found.append(np.unique(np.concatenate([np.zeros(0, np.uint64), *(seen(windows(t, k), sent.value) for k in lengths)])).view(np.int64))
        some = np.array([len(h) > 0 for h in found], bool)
        rows = batch.filter(pa.array(some == hit))
        return pa.RecordBatch.from_arrays([*rows.columns, pa.array([h for h in found if len(h)], pa.list_(pa.int64()))], names=[*batch.schema.names, "__hits"]) if hit else rows

    return common.map_batches(docs, per_batch, schema)


def _found(suspects: DataFrame, index: Index) -> DataFrame:
    """(__a, __b, item, coverage) of the different texts that items contaminate; __a and __b are hashes of the text."""
    texts = suspects.select("__a", "__b", "text", "__hits").dropDuplicates(["__a", "__b"])
    small = lambda df, ok: F.broadcast(df) if ok else df
    pairs = texts.select("__a", "__b", F.explode("__hits").alias("h")).join(small(index.seeds, index.n_seeds <= SMALL_ROWS), "h").select("__a", "__b", "item").distinct()
    # A text that meets many items does so in parts.
    parts = F.ceil(F.count(F.lit(1)).over(Window.partitionBy("__a", "__b")) / ITEMS_AT_ONCE)
    dealt = pairs.withColumn("part", F.pmod(F.xxhash64("item"), parts))
    goals = index.texts.select("item", F.col("text").alias("goal"))
    met = dealt.join(small(goals, index.chars <= SMALL_CHARS), "item").groupBy("__a", "__b", "part").agg(F.collect_list(F.struct("item", "goal")).alias("goals"))
    rows = met.join(texts.select("__a", "__b", "text"), ["__a", "__b"]).select("__a", "__b", "text", "goals")

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        out = []
        for a, b, text, goals in zip(*(_strings(batch, i) for i in range(4))):
            words = tokens(text)
            out += [(a, b, g["item"], c) for g in goals if (c := coverage(words, tokens(g["goal"])))]
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.float64())
        return pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], kind) for i, kind in enumerate(kinds)], ["__a", "__b", "item", "coverage"])

    return common.map_batches(rows, per_batch, "__a long, __b long, item long, coverage double")


def _keyed(docs: DataFrame) -> DataFrame:
    text = F.col("text").cast("string")
    return docs.withColumns({"__a": F.xxhash64(text), "__b": F.xxhash64(F.lit(1), text)})


def contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, item_id, coverage) of every contaminated document and item."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    index = Index(benchmark)
    suspects = common.materialize(_keyed(_suspects(rows, index, True)), "suspects")
    found = _found(suspects, index).join(index.ids, "item")
    return suspects.select("doc_id", "__a", "__b").join(found, ["__a", "__b"]).select("doc_id", "item_id", "coverage")


def keep_clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of docs that no item contaminates, with all their columns; only suspects are shuffled."""
    index = Index(benchmark)
    suspects = common.materialize(_keyed(_suspects(docs, index, True)), "suspects")
    guilty = _found(suspects, index).select("__a", "__b").distinct()
    cleared = suspects.join(guilty, ["__a", "__b"], "left_anti").select(*docs.columns)
    return _suspects(docs, index, False).unionByName(cleared)
