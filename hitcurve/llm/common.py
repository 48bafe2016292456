"""Passes over texts in Arrow batches."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


def documents(spark, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def row_pass(df: DataFrame, columns: list, schema: str, rows: Callable[[dict], dict], binary: tuple = ()) -> DataFrame:
    """Apply rows() to each Arrow batch of the chosen columns.

    rows gets {column: list} and returns {column: list or array} in the order of
    schema. Columns named in binary arrive as UTF-8 bytes. Only the chosen columns
    are read, so extra columns of df, clashing names included, never matter.
    """
    target = df.sparkSession.createDataFrame([], schema).schema
    fields = [(f.name, _arrow_type(f.dataType)) for f in target.fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            for part in _slices(batch):
                given = {n: (c.cast(pa.binary()) if n in binary else c).to_pylist() for n, c in zip(part.schema.names, part.columns, strict=True)}
                made = rows(given)
                arrays = [pa.array(made[n], type=t) for n, t in fields]
                if len(arrays[0]):
                    yield pa.RecordBatch.from_arrays(arrays, names=[n for n, _ in fields])
                del given, made, arrays
            pa.default_memory_pool().release_unused()

    return df.select(*columns).mapInArrow(run, target)


def added_columns(df: DataFrame, columns: list, schema: str, rows: Callable[[dict], dict], binary: tuple = ()) -> DataFrame:
    """All columns of df, untouched in Arrow, and those that rows() makes of the named ones; no row moves."""
    added = df.sparkSession.createDataFrame([], schema).schema
    fields = [(f.name, _arrow_type(f.dataType)) for f in added.fields]
    places = [df.columns.index(c) for c in columns]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            for part in _slices(batch):
                given = {n: (part.column(i).cast(pa.binary()) if n in binary else part.column(i)).to_pylist() for n, i in zip(columns, places, strict=True)}
                made = rows(given)
                yield pa.RecordBatch.from_arrays([*part.columns, *(pa.array(made[n], type=t) for n, t in fields)], names=[*part.schema.names, *(n for n, _ in fields)])
                del given, made
            pa.default_memory_pool().release_unused()

    return df.mapInArrow(run, type(df.schema)([*df.schema.fields, *added.fields]))


def free_name(df: DataFrame, name: str) -> str:
    """The name, or the name with the first number that makes it none of df's columns, letter case aside."""
    taken = {c.lower() for c in df.columns}
    return next(x for i in range(len(taken) + 1) if (x := f"{name}{i or ''}").lower() not in taken)


def _slices(batch: pa.RecordBatch, most: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """Parts of a batch of about `most` bytes, so that long texts don't add up in Python."""
    step = max(1, int(batch.num_rows * min(1.0, most / max(1, batch.nbytes))))
    for at in range(0, batch.num_rows, step):
        yield batch.slice(at, step)


def _arrow_type(kind) -> pa.DataType:
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(kind)


def with_row_id(df: DataFrame, *columns: str) -> DataFrame:
    """The columns and a row id that a recomputed scan gives again."""
    return df.select(*columns, F.monotonically_increasing_id().alias("row_id"))


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def window_hashes(h: np.ndarray, k: int, multiplier: int) -> np.ndarray:
    """Hashes of the k-long windows of a sequence of item hashes."""
    n = len(h) - k + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    a = np.uint64(multiplier)
    with np.errstate(over="ignore"):
        out = h[:n].copy()
        for j in range(1, k):
            out *= a
            out += h[j : j + n]
    return mix(out)
