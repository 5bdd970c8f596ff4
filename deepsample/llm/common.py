"""What the corpus operators share: reading tables, cutting lineage, and Arrow plumbing."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import sys
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

#: Arrow batches: rows and bytes. Long documents make the row count alone a poor bound.
BATCH_ROWS, BATCH_BYTES = 512, 16 << 20


def by_value(module_name: str) -> None:
    """Ship the functions of a module inside the task, so that executors need no copy of this package."""
    cloudpickle.register_pickle_by_value(sys.modules[module_name])


by_value(__name__)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; a temporary one only in local mode without that setting."""
    set_dir = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if set_dir:
        return set_dir.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    made = worker_cache("own_shared_dir", _own_dir)
    return f"file://{made}"


def _own_dir() -> str:
    made = tempfile.mkdtemp(prefix="deepsample-")
    atexit.register(shutil.rmtree, made, ignore_errors=True)
    return made


def fresh_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


@contextmanager
def small_batches(spark: SparkSession):
    """Bound the Arrow batches that executors fill for Python while this lasts; the session's own limits come back.

    By default a task's batch holds 10,000 texts at once, beside Spark's heap and again in each Python worker of the task.
    """
    limits = {"spark.sql.execution.arrow.maxRecordsPerBatch": BATCH_ROWS, "spark.sql.execution.arrow.maxBytesPerBatch": BATCH_BYTES}
    own = {k: spark.conf.get(k, None) for k in limits}
    try:
        for k, v in limits.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in own.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


#: What this driver has written to shared folders and not deleted yet, in order.
_written: list[str] = []


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write df to the shared folder and read it back: later stages restart from files, not from lineage.

    The files stay while a lazy result may read them: until discard(), sweep(), or the end of the driver.
    """
    path = note(df.sparkSession, fresh_path(df.sparkSession, label))
    with small_batches(df.sparkSession):
        df.write.parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back._written_at = path
    return back


def note(spark: SparkSession, path: str) -> str:
    """Have path deleted at the end of the driver, if not before."""
    worker_cache("swept_at_exit", lambda: atexit.register(lambda: delete(spark, list(_written))))
    _written.append(path)
    return path


def delete(spark: SparkSession, paths: list[str]) -> None:
    """Delete folders through the file system that Spark writes with. Spark has no call for it, and Connect sessions no way."""
    if hasattr(spark, "_jvm") and spark._jvm is not None and spark.sparkContext._jsc is not None:
        for path in paths:
            place = spark._jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
            if path in _written:
                _written.remove(path)


def discard(df: DataFrame) -> None:
    """Delete the files of a materialized frame that nothing reads any more."""
    if path := getattr(df, "_written_at", None):
        delete(df.sparkSession, [path])


def written() -> set[str]:
    return set(_written)


def sweep(spark: SparkSession, before: set[str], kept: DataFrame) -> None:
    """Delete what was written since before, but for the files of kept: its own inputs are read no more."""
    delete(spark, [p for p in list(_written) if p not in before and p != getattr(kept, "_written_at", None)])


def sliced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Batches of bounded size, whatever the session's limits are."""
    for batch in batches:
        step = max(1, min(BATCH_ROWS, batch.num_rows * BATCH_BYTES // max(1, batch.nbytes)))
        for at in range(0, batch.num_rows, step):
            yield batch.slice(at, step)


def map_batches(df: DataFrame, per_batch: Callable[[pa.RecordBatch], pa.RecordBatch], schema) -> DataFrame:
    """A narrow Arrow map, one output batch for each input batch, in batches of bounded size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            yield per_batch(batch)
        release_memory()

    return df.mapInArrow(run, schema)


def map_stream(df: DataFrame, per_task: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema) -> DataFrame:
    return df.mapInArrow(lambda batches: per_task(sliced(batches)), schema)


def worker_cache(key, make: Callable):
    """Keep what is dear to build (a tokenizer, a filter) once for each Python process."""
    kept = sys.__dict__.setdefault("_deepsample_kept", {})
    if key not in kept:
        kept[key] = make()
    return kept[key]


def without_nulls(schema: T.StructType) -> T.StructType:
    """The same fields, all nullable, as Arrow results are read."""
    return T.StructType([T.StructField(f.name, f.dataType, True) for f in schema])


def texts_as_bytes(column: pa.Array) -> list[bytes | None]:
    return column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist()


def release_memory() -> None:
    """Give what Arrow and the C library hold but do not use back to the system: workers live long and stand side by side."""
    pa.default_memory_pool().release_unused()
    libc = ctypes.CDLL(None)  # the C library of this process
    if hasattr(libc, "malloc_trim"):
        libc.malloc_trim(0)
