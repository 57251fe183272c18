"""Helpers shared by the training-data operators."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import wraps

import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import dropped, stored

#: Column that identifies an input row while an operator works on it.
ROW = "_lr_row"

#: Largest number of narrow rows (ids, hashes) that an operator broadcasts.
BROADCAST_ROWS = 1_000_000


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back, which cuts its lineage; deleted at the end of the driver's process at the latest."""
    return stored(df, name)


def discard(*frames: DataFrame) -> None:
    """Delete the files behind frames made by ``materialise``, once nothing reads them."""
    dropped(*frames)


def _scan_of_files(docs: DataFrame) -> bool:
    """Whether the frame is one Parquet scan with projections and filters that don't vary."""
    plan = docs._jdf.queryExecution().optimizedPlan()
    if not plan.deterministic():
        return False
    while plan.nodeName() in ("Project", "Filter"):
        plan = plan.children().apply(0)
    if plan.nodeName() != "LogicalRelation" and not plan.nodeName().startswith("Relation"):
        return False
    try:
        docs.select("_metadata.file_path", "_metadata.row_index")
    except AnalysisException:
        return False
    return True


def with_row(docs: DataFrame) -> DataFrame:
    """Give every input row an identity that repeated or null ids can't blur: the column ``_lr_row``.

    It is the number of the row's file, in the order of their names, and the row's place in
    the file, so every later scan gives the same numbers however it is cut into partitions.
    What isn't a plain scan of Parquet files is written as such first. Columns whose names
    begin with ``_lr_`` are reserved; an input with such a name is refused.
    """
    if taken := [c for c in docs.columns if c.startswith("_lr_")]:
        raise ValueError(f"column names beginning with _lr_ are reserved: {taken}")
    if not _scan_of_files(docs):
        docs = materialise(docs, "rows")
    names = [F.col(f"`{c}`") for c in docs.columns]
    seen = docs.select("*", F.col("_metadata.file_path").alias("_lr_file"), F.col("_metadata.row_index").alias("_lr_place"))
    files = sorted(r[0] for r in seen.select("_lr_file").distinct().toLocalIterator())
    if len(files) == 1:
        return seen.select(*names, F.col("_lr_place").alias(ROW))
    numbered = docs.sparkSession.createDataFrame(pa.table({"_lr_file": pa.array(files, pa.string()), "_lr_number": pa.array(range(len(files)), pa.int64())}))
    return seen.join(small(numbered, len(files)), "_lr_file").select(*names, (F.shiftleft("_lr_number", 40) + F.col("_lr_place")).alias(ROW))


def own_names_aside(operator: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """For operators on ``docs``: input columns named like the operators' own (``_lr_...``) are renamed for the time of the work."""

    @wraps(operator)
    def run(docs: DataFrame, *args, **options) -> DataFrame:
        away = {c: f"_held_{i}_{c}" for i, c in enumerate(docs.columns) if c.startswith("_lr_")}
        if not away:
            return operator(docs, *args, **options)
        return operator(docs.withColumnsRenamed(away), *args, **options).withColumnsRenamed({b: a for a, b in away.items()})

    return run


def small(df: DataFrame, rows: int, limit: int = BROADCAST_ROWS) -> DataFrame:
    """Mark ``df`` for broadcast if its counted ``rows`` stay below ``limit``."""
    return F.broadcast(df) if rows <= limit else df


def slices(batch: pa.RecordBatch, column: str, budget: int = 4_000_000) -> Iterator[pa.RecordBatch]:
    """Cut a batch so that each piece holds about ``budget`` bytes of ``column``.

    A single longer value still comes whole, in a piece of its own.
    """
    start, size = 0, 0
    lengths = pa.compute.binary_length(batch.column(column)).to_pylist()
    for i, n in enumerate(lengths):
        n = n or 0
        if i > start and size + n > budget:
            yield batch.slice(start, i - start)
            start, size = i, 0
        size += n
    if start < batch.num_rows:
        yield batch.slice(start)


def give_back() -> None:
    """Return freed memory to the system, so that an idle worker process stays small."""
    import ctypes
    import gc

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def batch_of(columns: dict, schema: pa.Schema) -> pa.RecordBatch:
    """A record batch from Python lists or numpy arrays."""
    return pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) for f in schema], schema=schema)
