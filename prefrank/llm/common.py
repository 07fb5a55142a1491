"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import sys
import types
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from prefrank.session import discard, materialise, shared_dir  # noqa: F401  (used by the operators)

#: Largest table, in bytes, that an operator here puts on every executor.
BROADCAST_BYTES = 64 << 20

def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def arrow_map(df: DataFrame, rows: Callable[[dict], dict], schema: str) -> DataFrame:
    """mapInArrow for a function from a batch's columns (lists) to the result's columns."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    out = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                made = rows(part.to_pydict())
                yield pa.RecordBatch.from_arrays([pa.array(made[f.name], f.type) for f in out], schema=out)

    return arrow_rows(df, run, schema)


def arrow_rows(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str | StructType) -> DataFrame:
    """mapInArrow whose worker gives its memory back after every task: Python workers are kept and used again, and what
    one operator has left in them would count against the next one's."""

    def tidy(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            release()

    return df.mapInArrow(tidy, schema)


def release() -> None:
    """Returns freed memory of this process to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
        ctypes.CDLL(None).malloc_trim(0)


def slices(batch: pa.RecordBatch, limit: int = 16 << 20) -> Iterator[pa.RecordBatch]:
    """Zero-copy slices of about `limit` bytes, so that long texts don't pile up as Python objects."""
    step = max(1, int(batch.num_rows * limit / max(limit, batch.nbytes)))
    for at in range(0, batch.num_rows, step):
        yield batch.slice(at, step)


def per_process(owner: str, key: object, make: Callable[[], object]) -> object:
    """make() once in each worker process: functions come by value, with globals of their own for every task.

    What another owner has left there is dropped, so a worker holds the tables of one operator at a time.
    """
    module = sys.modules.setdefault("_prefrank_kept", types.ModuleType("_prefrank_kept"))
    if getattr(module, "owner", None) != owner:
        module.owner, module.kept = owner, {}
    if key not in module.kept:
        module.kept[key] = make()
    return module.kept[key]


def small_enough(df: DataFrame, row_bytes: int, limit: int = BROADCAST_BYTES) -> bool:
    """Whether a materialised df, at so many bytes a row in memory, may be broadcast."""
    return df.count() * row_bytes <= limit


def maybe_broadcast(df: DataFrame, row_bytes: int, limit: int = BROADCAST_BYTES) -> DataFrame:
    return F.broadcast(df) if small_enough(df, row_bytes, limit) else df


def shuffled(df: DataFrame) -> DataFrame:
    """df for a join by sorted keys that are several columns or bytes. Broadcast, however few its rows, such a table takes a
    whole memory page on every executor until the driver collects it, and loops make many."""
    return df.hint("merge")
