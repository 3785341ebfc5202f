"""Pieces that several operators share: documents in Arrow batches, broadcast files, bounded caches."""

from __future__ import annotations

import contextlib
import ctypes
import gc
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession

from cooccur.sources.tables import load_table, spread

#: Text bytes that a Python worker handles at a time; bounds its memory whatever the batch size.
CHUNK_BYTES = 2 << 20
#: Bytes of an Arrow batch between the JVM and a Python worker; both sides hold a few of them at a time.
BATCH_BYTES = 8 << 20
#: Files that are sent to every executor may be no larger.
MAX_SIDE_FILE = 64 << 20


def relax_gc() -> None:
    """Let Python's cycle collector run seldom in workers that keep millions of small tuples without cycles."""
    gc.set_threshold(500_000, 50, 100)


def small_batches(df: DataFrame) -> DataFrame:
    """The same frame, after bounding the bytes of the session's Arrow batches (a setting that may change at any time)."""
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", f"{BATCH_BYTES}b")
    return df


def trim() -> None:
    """Give memory that this Python worker has freed back to the system; other workers and the JVM share the executor's."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such function
        ctypes.CDLL(None).malloc_trim(0)


_state: dict = {}


def drop_state() -> None:
    """Forget what another operator has left in this Python worker."""
    worker_state(None, lambda: None)


def worker_state(key: object, make: Callable):
    """What an operator keeps in a Python worker between tasks; it replaces what another one has left there."""
    if "key" not in _state or _state["key"] != key:
        _state.clear()
        gc.collect()
        relax_gc()
        trim()
        _state.update(value=make(), key=key)
    return _state["value"]


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "documents")


def broadcast_file(spark: SparkSession, path: str):
    """The bytes of a vocabulary file on every executor, after a check of its size."""
    with open(path, "rb") as f:
        data = f.read(MAX_SIDE_FILE + 1)
    if len(data) > MAX_SIDE_FILE:
        raise ValueError(f"{path} is larger than {MAX_SIDE_FILE} bytes")
    return spark.sparkContext.broadcast(data)


class BoundedCache(dict):
    """Results of ``make`` by key; emptied when it holds ``limit`` of them, so memory stays bounded."""

    def __init__(self, make: Callable, limit: int = 700_000):
        super().__init__()
        self.make, self.limit = make, limit

    def __missing__(self, key):
        if len(self) >= self.limit:
            self.clear()
        value = self[key] = self.make(key)
        return value


def chunks(batches: Iterator[pa.RecordBatch], text: int = 1, limit: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Arrow batches cut so that the text column of each has about ``limit`` bytes, one row at least."""
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        column = batch.column(text)
        if column.nbytes <= limit:
            yield batch
            continue
        lengths = pa.compute.fill_null(pa.compute.binary_length(column), 0).to_numpy()
        start = held = 0
        for i in range(n):
            held += int(lengths[i])
            if held >= limit or i == n - 1:
                yield batch.slice(start, i + 1 - start)
                start, held = i + 1, 0


def map_texts(docs: DataFrame, fields: str, kernel: Callable, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, text)`` through ``kernel(list of texts) -> list of columns``; null texts arrive as ''.

    The result holds the id column, unchanged, and ``fields``; it reads no other
    column, so extra columns of any name do no harm.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"`{id_col}` {kind}, {fields}"

    def run(batches):
        for batch in chunks(batches):
            texts = [t or "" for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *map(_array, kernel(texts))], names=[id_col, *_names(fields)]
            )

    return spread(small_batches(docs).select(id_col, text_col)).mapInArrow(run, schema)


def _array(values):
    return values if isinstance(values, (pa.Array, pa.ChunkedArray)) else pa.array(values)


def _names(fields: str) -> list[str]:
    return [part.split()[0] for part in fields.split(",")]
