"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import ctypes
import sys
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import _parse_datatype_string

from grainmine.sources.storage import discard, materialise, shared_dir

__all__ = ["WORKER_STORE", "ascii_lower", "discard", "give_back", "map_batches", "materialise", "read", "shared_dir", "text_bytes"]


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def ascii_lower(col: Column) -> Column:
    return F.translate(col, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


#: Name of the module-like store in which a worker process keeps what many tasks of one stage share.
WORKER_STORE = "_grainmine_worker_store"


def give_back() -> None:
    """Hand freed memory back to the system: workers wait idle between stages while the JVM needs it."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # not every C library has it
        ctypes.CDLL(None).malloc_trim(0)


def map_batches(df: DataFrame, schema: str, make: Callable[[], Callable[[pa.RecordBatch], dict]], keep_store: bool = False) -> DataFrame:
    """Run a per-batch kernel; ``make`` builds it once per task and it returns one column list per schema field.

    A kernel that does not use the worker's store empties it, so that no stage pays for an earlier one's.
    """
    target = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not keep_store:
            sys.modules.pop(WORKER_STORE, None)
        kernel = make()
        for batch in batches:
            for lo in range(0, batch.num_rows, 2048):
                yield from _emit(kernel(batch.slice(lo, 2048)), target)
        del kernel
        give_back()

    return df.mapInArrow(run, schema)


def _emit(columns: dict, target: pa.Schema) -> Iterator[pa.RecordBatch]:
    arrays = [c if isinstance(c := columns[f.name], (pa.Array, pa.ChunkedArray)) else pa.array(c, f.type) for f in target]
    yield pa.RecordBatch.from_arrays([a if a.type == f.type else a.cast(f.type) for a, f in zip(arrays, target, strict=True)], schema=target)


def text_bytes(values: pa.Array) -> Iterator[bytes]:
    """UTF-8 bytes of each text without decoding; null counts as empty."""
    values = values.cast(pa.large_binary()) if pa.types.is_large_string(values.type) else values.cast(pa.binary())
    for v in values:
        yield v.as_py() or b""
