"""Byte-level BPE encoding and decoding over overlapping chunks.

A text of up to CHUNK characters is encoded in place. A longer one is cut into chunks that overlap by OVERLAP
characters and are dealt to all tasks. Each chunk is pre-tokenised on its own; from the first pre-token boundary that
it shares with its predecessor in their overlap both agree, because the pattern looks only ahead. Where chunks share none
(a pre-token longer than the overlap), the chunks up to the next meeting are read once more as one stretch, and what it shares with its
last chunk is the next boundary. Texts are then split at these boundaries, and the pieces are encoded in parallel
and put together by document. A boundary counts only after a character that is not white space, and only if the pre-token before it
comes out the same when the text ends there, so a piece needs no context. A single endless pre-token is one piece.
All cutting is linear in the text. Decoding concatenates the bytes of the ids.

Defined cases: null counts as empty and gives no ids; equal rows give equal results, one for each row.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import pyarrow as pa
import regex
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from . import common

common.by_value(__name__)

CHUNK, OVERLAP = 32_768, 512


def load(vocabulary: str, pattern: str) -> tiktoken.Encoding:
    def make():
        with open(vocabulary, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        return tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})

    return common.worker_cache(("bpe", vocabulary, pattern), make)


def boundaries(chunk: str, pattern: str, ranges: list[tuple[int, int]]) -> list[list[int]]:
    """For each [begin, end), in order: the starts of pre-tokens there at which the chunk can be cut."""
    compiled = common.worker_cache(("pattern", pattern), lambda: regex.compile(pattern))
    out, number, before = [[] for _ in ranges], 0, 0
    for m in compiled.finditer(chunk):
        s = m.start()
        while number < len(ranges) and s >= ranges[number][1]:
            number += 1
        if number == len(ranges):
            break
        if s >= max(ranges[number][0], 1) and not chunk[s - 1].isspace():
            alone = compiled.match(chunk, before, s)
            if alone and alone.end() == s:
                out[number].append(s)
        before = s
    return out


def _encoded(rows: DataFrame, keys: list[str], vocabulary: str, pattern: str) -> DataFrame:
    """keys and ids of every row's text."""
    n = len(keys)

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        coder = load(vocabulary, pattern)
        ids = [coder.encode_ordinary(t) if t else [] for t in batch.column(n).to_pylist()]
        return pa.RecordBatch.from_arrays([*batch.columns[:n], pa.array(ids, pa.list_(pa.int32()))], [*keys, "ids"])

    schema = rows.select(*keys).schema.add("ids", T.ArrayType(T.IntegerType()))
    return common.map_batches(rows.select(*keys, "text"), per_batch, schema)


def cutter(spans, at_once: int = 128):
    """A map from rows (key, .., text) to (key, number, part) for every (number, begin, end) that spans(.., text) names."""

    def per_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []

        def packed():
            out = pa.RecordBatch.from_arrays([pa.array([h[0] for h in held], pa.int64()), pa.array([h[1] for h in held], pa.int32()), pa.array([h[2] for h in held], pa.string())], ["key", "number", "text"])
            held.clear()
            return out

        for batch in batches:
            for key, *others in zip(*(c.to_pylist() for c in batch.columns)):
                for number, begin, end in spans(*others):
                    held.append((key, number, others[-1][begin:end]))
                    if len(held) >= at_once:
                        yield packed()
        if held:
            yield packed()

    return per_task


def _cut_up(rows: DataFrame, spans, schema: str, at_once: int = 128) -> DataFrame:
    return common.map_stream(rows, cutter(spans, at_once), schema)


def pieces(long_docs: DataFrame, pattern: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """(key, number, text): the texts of long_docs (key, text) cut where the boundaries of neighbouring chunks resynchronise."""
    schema = "key long, number int, text string"
    chunks = _cut_up(long_docs.select("key", "text"), lambda text: [(k, k * chunk, (k + 1) * chunk + overlap) for k in range(-(-len(text) // chunk))], schema)
    ints = pa.list_(pa.int32())

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        heads, tails = [], []
        for k, text in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
            head, tail = boundaries(text, pattern, [(0, overlap), (chunk, chunk + overlap)])
            heads.append([m + k * chunk for m in head])
            tails.append([m + k * chunk for m in tail])
        return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(heads, ints), pa.array(tails, ints)], ["key", "k", "head", "tail"])

    marks = common.map_batches(chunks.repartition("key", "number"), per_batch, "key long, k int, head array<int>, tail array<int>")
    by_text = Window.partitionBy("key").orderBy("k")
    met = common.materialize(marks.select("key", "k", F.array_min(F.array_intersect("head", F.lag("tail").over(by_text))).alias("cut")), "chunk-meetings")
    # Chunks that do not meet their predecessors, with the chunk before them, are one stretch.
    failed = met.where("k > 0 and cut is null").withColumn("run", F.col("k") - F.row_number().over(by_text))
    stretches = failed.groupBy("key", "run").agg(F.min("k").alias("first"), F.max("k").alias("last"))
    before = met.select(F.col("key").alias("__key"), F.col("k").alias("__k"), F.col("cut").alias("__cut"))
    known = stretches.join(before, (F.col("key") == F.col("__key")) & (F.col("first") - 1 == F.col("__k"))).select("key", F.struct("last", F.coalesce("__cut", F.lit(0)).alias("begin")).alias("s"))
    # A document has at most as many stretches as chunks, and its row holds its whole text anyway.
    rows = known.groupBy("key").agg(F.collect_list("s").alias("s")).join(long_docs, "key").select("key", "s", "text")
    stretched = _cut_up(rows, lambda s, text: [(x["last"], x["begin"], (x["last"] + 1) * chunk + overlap) for x in s], schema, 1)
    stretched = stretched.join(known.select("key", F.col("s.last").alias("number"), F.col("s.begin").alias("begin")), ["key", "number"])

    def again(batch: pa.RecordBatch) -> pa.RecordBatch:
        cuts = []
        for last, begin, text in zip(*(batch.column(i).to_pylist() for i in (1, 2, 3))):
            at = last * chunk - begin
            own = {m + at for m in boundaries(text[at:], pattern, [(0, chunk + overlap)])[0]}
            cuts.append(next((m + begin for m in boundaries(text, pattern, [(at, at + chunk + overlap)])[0] if m in own), None))
        return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(cuts, pa.int32())], ["key", "k", "cut"])

    resumed = common.map_batches(stretched.select("key", "number", "begin", "text"), again, "key long, k int, cut int")
    # After a stretch that shares nothing with its last chunk no boundary is proven.
    lost = resumed.where("cut is null").groupBy("key").agg(F.min("k").alias("lost"))
    cuts = met.where("k > 0 and cut is not null").unionByName(resumed.where("cut is not null")).join(lost, "key", "left").where("lost is null or k < lost").groupBy("key").agg(F.sort_array(F.collect_set("cut")).alias("cuts"))

    def spans(cuts, text):
        edges = [0, *(cuts or []), len(text)]
        return [(n, s, e) for n, (s, e) in enumerate(zip(edges, edges[1:]))]

    whole = long_docs.join(cuts, "key", "left").select("key", "cuts", "text")
    return _cut_up(whole, spans, schema).repartition("key", "number")


def _split(docs: DataFrame, vocabulary: str, pattern: str, chunk: int, overlap: int) -> tuple[DataFrame, DataFrame]:
    """(doc_id, text) of the short texts, and (doc_id, ids) of the long ones."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    is_long = F.length("text") > chunk
    # Numbered once and written, so that a lost executor cannot renumber rows that others have seen.
    numbered = common.materialize(rows.where(is_long).select(F.monotonically_increasing_id().alias("key"), "doc_id", "text"), "long-texts")
    parts = _encoded(pieces(numbered.select("key", "text"), pattern, chunk, overlap), ["key", "number"], vocabulary, pattern)
    joined = parts.groupBy("key").agg(F.sort_array(F.collect_list(F.struct("number", "ids"))).alias("parts"))
    ids = F.flatten(F.col("parts")["ids"])
    return rows.where(~is_long), numbered.select("key", "doc_id").join(joined, "key").select("doc_id", ids.alias("ids"))


def encode(docs: DataFrame, vocabulary: str, pattern: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """(doc_id, ids) of every row of docs."""
    short, long = _split(docs, vocabulary, pattern, chunk, overlap)
    return _encoded(short, ["doc_id"], vocabulary, pattern).unionByName(long)


def decode_bytes(ids: list[int], vocabulary: str, pattern: str) -> bytes:
    return load(vocabulary, pattern).decode_bytes(ids)


_DIGESTS = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def _digested(doc_id: pa.Array, lists: list[list[int]], coder: tiktoken.Encoding, ids: pa.Array | None) -> pa.RecordBatch:
    sha = lambda b: hashlib.sha256(b).hexdigest()
    out = [
        doc_id,
        pa.array([len(x) for x in lists], pa.int64()),
        pa.array([sha(" ".join(map(str, x)).encode()) for x in lists], pa.string()),
        pa.array([sha(coder.decode_bytes(x)) for x in lists], pa.string()),
    ]
    return pa.RecordBatch.from_arrays(out + [ids] * (ids is not None), ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"] + ["ids"] * (ids is not None))


def digests(encoded: DataFrame, vocabulary: str, pattern: str, with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 (and ids, if wanted) of encoded (doc_id, ids)."""

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        return _digested(batch.column(0), batch.column(1).to_pylist(), load(vocabulary, pattern), batch.column(1) if with_ids else None)

    return common.map_batches(encoded.select("doc_id", "ids"), per_batch, _DIGESTS + ", ids array<int>" * with_ids)


def tokens(docs: DataFrame, vocabulary: str, pattern: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """digests(encode(docs), with_ids=True), where a short text's ids do not leave the worker between both."""
    short, long = _split(docs, vocabulary, pattern, chunk, overlap)

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        coder = load(vocabulary, pattern)
        lists = [coder.encode_ordinary(t) if t else [] for t in batch.column(1).to_pylist()]
        return _digested(batch.column(0), lists, coder, pa.array(lists, pa.list_(pa.int32())))

    return common.map_batches(short, per_batch, _DIGESTS + ", ids array<int>").unionByName(digests(long, vocabulary, pattern, with_ids=True))
