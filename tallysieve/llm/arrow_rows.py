"""Helpers to run batch functions over chosen columns of a DataFrame by Arrow."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

#: A batch is worked on in slices of about so many bytes, so that a worker's memory does not follow the batch size.
SLICE_BYTES = 8 << 20


def map_rows(df: DataFrame, columns: list[str], make: Callable[[], Callable[..., dict]], schema: str) -> DataFrame:
    """Apply to slices of each Arrow batch a function from lists (one per column) to a dict of output columns.

    ``make`` runs once in each task and returns the function, which may keep state for
    the task. Only ``columns`` are sent, whatever else the table has.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        try:
            for batch in batches:
                for part in slices(batch):
                    yield pa.RecordBatch.from_pydict(work(*(part.column(i).to_pylist() for i in range(len(columns)))))
        finally:
            del work
            release_memory()

    return df.select(*[df[c] for c in columns]).mapInArrow(run, schema)


def keep_rows(df: DataFrame, text: str, make: Callable[[], Callable[[list], list[bool]]]) -> DataFrame:
    """The rows, with all their columns, for whose text a function says so: decided where the rows
    are, without an exchange, whether or not they have an id.

    ``make`` runs once in each task and returns the function from a list of texts to booleans.
    """
    at = df.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        try:
            for batch in batches:
                for part in slices(batch):
                    yield part.filter(pa.array(work(part.column(at).to_pylist()), pa.bool_()))
        finally:
            del work
            release_memory()

    return df.mapInArrow(run, df.schema)


def slices(batch: pa.RecordBatch, size: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The rows of a batch in equal counts of about ``size`` bytes; none for an empty batch."""
    step = max(1, batch.num_rows * size // max(batch.nbytes, 1))
    for at in range(0, batch.num_rows, step):
        yield batch.slice(at, step)


def release_memory() -> None:
    """Give what a finished task held back to the system: workers serve many tasks, beside an executor of fixed size."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def texts_of(values: list[str | None]) -> list[str]:
    """Null texts count as empty."""
    return [v or "" for v in values]
