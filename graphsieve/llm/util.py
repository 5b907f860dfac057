"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import gc
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from graphsieve.plans.lineage import shared_dir

#: Bytes of text handled at once by an Arrow function; one longer text is handled alone.
SLICE_BYTES = 24 << 20


def slices(batch: pa.RecordBatch, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batch in pieces of about ``limit`` bytes."""
    if batch.num_rows == 0:
        return
    step = max(1, int(batch.num_rows * limit / max(1, batch.nbytes)))
    for lo in range(0, batch.num_rows, step):
        yield batch.slice(lo, step)


def arrow_map(df: DataFrame, fn: Callable[[pa.RecordBatch], dict], schema: T.StructType, limit: int = SLICE_BYTES) -> DataFrame:
    """``mapInArrow`` with bounded slices; ``fn`` returns columns by name."""
    names = schema.fieldNames()
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(schema)

    def run(batches):
        for batch in batches:
            for part in slices(batch, limit):
                got = fn(part)
                yield pa.RecordBatch.from_arrays([pa.array(got[n], type=arrow.field(n).type) for n in names], schema=arrow)

    return df.mapInArrow(run, schema)


#: Functions with an ``lru_cache`` whose contents are large; each module adds its own.
LARGE_CACHES: list = []


def tidy_worker() -> None:
    """Called where a task begins work of another kind: a Python worker that is used again gives up what earlier
    tasks left in it (vocabulary caches, tables of powers, freed pages)."""
    for cached in LARGE_CACHES:
        cached.cache_clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def partition_id() -> int:
    ctx = TaskContext.get()
    return ctx.partitionId() if ctx else 0


def checkpoint(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the shared folder: cuts lineage and survives lost executors."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: cuts lineage and keeps column pruning."""
    gc.collect()  # with what is no longer referenced, Spark's cleaner drops its shuffle files
    df.sparkSession.sparkContext._jvm.System.gc()
    at = f"{shared_dir(df.sparkSession).rstrip('/')}/stored-{uuid.uuid4().hex}"
    df.write.parquet(at)
    _STORED.append(at)
    return df.sparkSession.read.schema(df.schema).parquet(at)


def _delete(spark: SparkSession, at: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def discard(df: DataFrame) -> None:
    """Delete the folder of a ``stored`` table that nothing reads any more."""
    for at in {name.rsplit("/", 1)[0] for name in df.inputFiles()}:
        if at.rsplit("/", 1)[-1].startswith("stored-"):
            _delete(df.sparkSession, at)


#: Folders of this driver's stored tables, in order.
_STORED: list[str] = []


def stored_count() -> int:
    return len(_STORED)


def stored_alone(df: DataFrame, since: int) -> DataFrame:
    """``stored``, and then the tables stored after the first ``since`` are deleted: for steps of one run that read nothing but the
    result of the step before."""
    out = stored(df)
    for at in _STORED[since:-1]:
        _delete(df.sparkSession, at)
    del _STORED[since:-1]
    return out


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def tokenizer_file(name: str) -> str:
    """Path of a public vocabulary file; the vocabulary itself is never copied here."""
    from graphsieve import _tokenizer_assets

    return _tokenizer_assets.path(name)
