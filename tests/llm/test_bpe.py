"""op8 on texts without blanks, with pre-tokens longer than an overlap, and on very long texts."""

import base64
import random
import time

from deepsample import _tokenizer_assets
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from deepsample.llm import bpe, common

VOCABULARY, PATTERN = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN
#: Groups of three digits: a chunk that begins inside a long number is out of step until it ends.
THREES = r"\p{L}+|\p{N}{1,3}|[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def _texts():
    rng = random.Random(1)
    b64 = base64.b64encode(rng.randbytes(6000)).decode()
    han = "".join(chr(rng.randrange(0x4E00, 0x9F00)) if rng.random() < 0.95 else "。" for _ in range(6000))
    blanks = " " * 2500 + "a" + " " * 1000 + "\t\n" * 900 + "b c d " * 100
    mixed = "some words here, it's  good\n\n" * 40 + "x" * 3000 + " then more 'words' 123 " * 60 + "=" * 1500 + "\n" * 700 + "end's" * 300 + "7" * 2001 + "a b" * 300
    return [b64, han, blanks, mixed, "function(a){return a+1;}" * 300, mixed + b64 + blanks + han + mixed, "x" * 5000, "x" * 3000 + "'s" * 10, None, ""]


@pytest.mark.parametrize("chunk,overlap,pattern", [(400, 60, PATTERN), (64, 16, PATTERN), (1000, 30, PATTERN), (300, 40, THREES)])
def test_texts_that_do_not_resynchronise_at_once(spark, chunk, overlap, pattern):
    texts = _texts()
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumns({c: F.lit(1) for c in ("key", "number", "k", "cut", "cuts")})
    coder = bpe.load(VOCABULARY, pattern)
    got = {r.doc_id: r.ids for r in bpe.encode(df, VOCABULARY, pattern, chunk, overlap).collect()}
    assert all(got[i] == coder.encode_ordinary(t or "") for i, t in enumerate(texts)) and len(got) == len(texts)
    rows = df.where("text <> ''").select(F.col("doc_id").alias("key"), "text")
    n = {r.key: r["count"] for r in bpe.pieces(rows, pattern, chunk, overlap).groupBy("key").count().collect()}
    assert min(n[i] for i in (0, 1, 3, 4, 5)) >= 4 and n[6] == 1 and n[5] > n[3]  # cut again after each long pre-token


def test_tokens_equal_digests_of_encoded_texts(spark):
    texts = [*_texts(), "short one", "short one"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = bpe.digests(bpe.encode(df, VOCABULARY, PATTERN, 400, 60), VOCABULARY, PATTERN, with_ids=True)
    got = bpe.tokens(df, VOCABULARY, PATTERN, 400, 60)
    assert got.schema == want.schema and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and got.count() == len(texts)
    assert bpe.tokens(df.limit(0), VOCABULARY, PATTERN).count() == 0


def test_what_is_written_takes_small_batches_and_leaves_the_session_alone(spark):
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    sizes = lambda batches: (pa.RecordBatch.from_arrays([pa.array([b.num_rows])], ["n"]) for b in batches)
    for own in (None, "3000"):
        if own:
            spark.conf.set(key, own)
        before = spark.conf.get(key)
        got = common.materialize(spark.range(5000, numPartitions=1).mapInArrow(sizes, "n long"), "sizes")
        assert got.agg(F.max("n"), F.sum("n")).first() == (common.BATCH_ROWS, 5000) and spark.conf.get(key) == before
    spark.conf.unset(key)


def test_empty_table(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert bpe.digests(bpe.encode(df, VOCABULARY, PATTERN), VOCABULARY, PATTERN).count() == 0


def test_cutting_is_linear():
    text = "some words here, 日本 it's  good\n\n" * 500_000  # 16 million characters
    batch = pa.RecordBatch.from_arrays([pa.array([1]), pa.array([text])], ["key", "text"])
    began = time.time()
    spans = lambda text: [(k, k * bpe.CHUNK, (k + 1) * bpe.CHUNK + bpe.OVERLAP) for k in range(-(-len(text) // bpe.CHUNK))]
    assert sum(b.num_rows for b in bpe.cutter(spans)(iter([batch]))) == -(-len(text) // bpe.CHUNK)
    assert time.time() - began < 2
