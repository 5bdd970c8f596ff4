"""Token ids in Parquet: list columns of known encodings, controlled row groups and pages, selective reads.

Documents are range-partitioned and sorted by doc_id, so file `shard` holds smaller ids than file `shard + 1`. Every row
carries its ordinal in the file and the tokens before it in that file; ids are dictionary-encoded (a vocabulary
fits one dictionary page), the rising columns delta-encoded, and column indexes let a reader of some doc_ids or of
metadata alone skip the token pages. Global starts need only the sums of the files.

Ids come from the `tokenizers` library with its defaults (so the string of an added token gives that token's id); each distinct word is given to it once in a batch and frequent ones once in a process.

Defined cases: a null or empty text holds the end id only; a null doc_id sorts first; rows that share a doc_id follow each
other in the order of their texts.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import common

common.by_value(__name__)

END_ID = 2
#: Distinct words whose ids each Python process keeps.
MAX_KEPT, RUN = 250_000, 256
#: Stands for the id of a word that cannot be told from the white space around it.
UNSPLIT = -1
ROW_GROUP, PAGE, PAGE_ROWS = 32 << 20, 1 << 20, 4096
WRITE_OPTIONS = {
    "parquet.writer.version": "PARQUET_2_0",
    "parquet.block.size": ROW_GROUP,
    "parquet.page.size": PAGE,
    "parquet.page.row.count.limit": PAGE_ROWS,
    "parquet.enable.dictionary": "false",
    "parquet.enable.dictionary#ids.list.element": "true",
    "compression": "zstd",
}
FILE_SCHEMA = "shard int, pos long, doc_id long, before long, n_tokens int, ids array<int>"


class Encoder:
    """The library's tokenizer, and the ids of words (runs between single blanks) seen so far.

    A blank between two other characters always opens a pre-token, so a word's ids do not depend on the words around it. An
    empty word, or one with white space at either end, has no such blank beside it: its text goes to the library whole. So does a text
    with the string of an added token, which the library looks for before it splits.
    """

    def __init__(self, vocabulary: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core; threads would each keep memory of their own
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(vocabulary)
        self.added = [t.content for t in self.library.get_added_tokens_decoder().values()]
        by_id = sorted((number, token) for token, number in self.library.get_vocab().items())
        self.opens = np.zeros(by_id[-1][0] + 1, bool)
        self.opens[[number for number, token in by_id if token.startswith("\u0120")]] = True  # the blank in byte-level vocabularies
        # The words kept, as they stand after a blank, and their ids.
        self.words = pa.array([], pa.string())
        self.flat, self.size = np.zeros(0, np.int32), np.zeros(0, np.int32)

    def _ids(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Concatenated ids of words that stand after a blank, and their number for each.

        The library gets texts of RUN words: a word's first id, and no other, opens with the blank, so the ids can be told apart again.
        """
        texts = [" " + " ".join(words[i : i + RUN]) for i in range(0, len(words), RUN)]
        flat = np.fromiter(chain.from_iterable(e.ids for e in self.library.encode_batch_fast(texts, add_special_tokens=False)), np.int32)
        first = np.flatnonzero(self.opens[flat])
        if len(first) != len(words):
            raise ValueError("words and their first ids do not match")
        return flat, np.diff(np.append(first, len(flat))).astype(np.int32)

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts, each followed by the end id, and where each text's ids end.

        Arrow splits, numbers and looks up the words; Python sees only those that are not kept, once each.
        """
        texts = pc.fill_null(texts, "")
        whole = np.zeros(len(texts), bool)
        for token in self.added:
            whole |= pc.match_substring(texts, token).to_numpy(zero_copy_only=False)
        lists = pc.split_pattern(pc.if_else(pa.array(whole), "", texts), " ")
        offsets = lists.offsets.to_numpy() - lists.offsets[0].as_py()
        words = lists.flatten()
        begin, end = offsets[:-1], offsets[1:]
        first = words.take(pa.array(begin)).to_pylist()
        numbered = words.dictionary_encode()
        distinct = numbered.dictionary
        place = pc.fill_null(pc.index_in(distinct, value_set=self.words), -1).to_numpy().copy()
        unseen = place < 0
        new = distinct.filter(pa.array(unseen))
        plain = pc.and_(pc.equal(pc.utf8_trim_whitespace(new), new), pc.greater(pc.binary_length(new), 0))
        new = new.filter(plain)
        flat, size = self._ids(new.to_pylist())
        lead = [[UNSPLIT] if alone or w and w[-1].isspace() else e.ids for alone, w, e in zip(whole, first, self.library.encode_batch_fast(first, add_special_tokens=False))]
        # One table of ids: kept words, new ones, first words of texts, the end id, and what stands for a word that cannot be split off.
        n_kept, n_new = len(self.words), len(new)
        table = np.concatenate([self.flat, flat, np.fromiter(chain.from_iterable(lead), np.int32), np.array([END_ID, UNSPLIT], np.int32)])
        sizes = np.concatenate([self.size, size, np.fromiter(map(len, lead), np.int32, len(lead)), np.ones(2, np.int32)])
        starts = np.cumsum(sizes, dtype=np.int64).astype(np.int32) - sizes
        at_new = np.full(int(unseen.sum()), len(sizes) - 1, np.int32)
        at_new[plain.to_numpy(zero_copy_only=False)] = n_kept + np.arange(n_new)
        place[unseen] = at_new
        at = place[numbered.indices.to_numpy()]
        at[begin] = n_kept + n_new + np.arange(len(first))
        at = np.insert(at, end, len(sizes) - 2)
        n = sizes[at]
        word_ends = np.cumsum(n, dtype=np.int64)
        ids = table[np.repeat(starts[at] - (word_ends - n), n) + np.arange(word_ends[-1] if len(n) else 0)]
        ends = word_ends[end + np.arange(len(first))]
        if len(ids) and ids.min() < 0:
            parts = np.split(ids, ends[:-1])
            for k, part in enumerate(parts):
                if part.min() < 0:
                    parts[k] = np.array([*self.library.encode(texts[k].as_py(), add_special_tokens=False).ids, END_ID], np.int32)
            ids, ends = np.concatenate(parts), np.cumsum([len(x) for x in parts])
        room = min(MAX_KEPT - n_kept, n_new)  # frequent words come early
        if room > 0:
            self.words = pa.concat_arrays([self.words, new.slice(0, room)])
            self.flat, self.size = np.concatenate([self.flat, flat[: size[:room].sum()]]), np.concatenate([self.size, size[:room]])
        return ids, ends


def joined(batches: Iterator[pa.RecordBatch], rows: int = 2048, size: int = 3 << 20) -> Iterator[pa.RecordBatch]:
    """Batches put together up to so many rows and bytes: the more words a batch holds, the fewer of them are new."""
    held = []
    for batch in batches:
        held.append(batch)
        if sum(b.num_rows for b in held) >= rows or sum(b.nbytes for b in held) >= size:
            yield pa.concat_batches(held)
            held = []
    if held and sum(b.num_rows for b in held):
        yield pa.concat_batches(held)


def write(docs: DataFrame, vocabulary: str, path: str) -> None:
    """Encode docs and write the token files to path."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    dealt = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text").select(F.spark_partition_id().alias("shard"), "doc_id", "text")

    def per_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = common.worker_cache(("tokenizers", vocabulary), lambda: Encoder(vocabulary))
        pos = before = 0
        for batch in joined(batches):
            ids, ends = coder.encode(batch.column(2))
            n = np.diff(ends, prepend=0)
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]).astype(np.int32)), pa.array(ids))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(np.arange(pos, pos + len(n))), batch.column(1), pa.array(before + ends - n), pa.array(n.astype(np.int32)), lists],
                ["shard", "pos", "doc_id", "before", "n_tokens", "ids"],
            )
            pos, before = pos + len(n), before + int(n.sum())
            del ids, lists  # before the next batch is encoded
            common.release_memory()

    common.map_stream(dealt, per_task, FILE_SCHEMA).write.options(**WRITE_OPTIONS).parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(FILE_SCHEMA).parquet(path)


def index(spark: SparkSession, path: str) -> DataFrame:
    """(shard, base): tokens before each file, one row a file; reads metadata columns only."""
    sums = read(spark, path).groupBy("shard").agg(F.sum("n_tokens").alias("n"))
    return sums.select("shard", F.coalesce(F.sum("n").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))


def read_documents(spark: SparkSession, path: str, low: int, high: int) -> DataFrame:
    """doc_id and ids of documents in [low, high]; the range reaches the scan and prunes row groups and pages."""
    return read(spark, path).where(F.col("doc_id").between(low, high)).select("doc_id", "ids")


def checksums(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the files."""

    def per_batch(batch: pa.RecordBatch) -> pa.RecordBatch:
        lists = batch.column(3)
        offsets, values = lists.offsets.to_numpy(), lists.values.to_numpy(zero_copy_only=False).astype("<u4")
        crc = [zlib.crc32(values[a:b].tobytes()) for a, b in zip(offsets[:-1], offsets[1:])]
        return pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(np.diff(offsets).astype(np.int64)), pa.array(crc, pa.int64())], ["shard", "doc_id", "before", "n_tokens", "ids_crc32"])

    found = common.map_batches(read(spark, path).select("shard", "doc_id", "before", "ids"), per_batch, "shard int, doc_id long, before long, n_tokens long, ids_crc32 long")
    # One row for each file.
    return found.join(F.broadcast(index(spark, path)), "shard").select("doc_id", (F.col("base") + F.col("before")).alias("start"), "n_tokens", "ids_crc32")
