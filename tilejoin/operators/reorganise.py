"""Reorganisation of arrays: scan, redimension, rechunk, hash buckets, sort.

A target schema names for each of its fields a field of the source; dimensions and attributes may change places.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..array import ArrayFrame
from ..functions.address import chunk_id, portable_hash
from ..schema import ArraySchema


def scan(array: ArrayFrame) -> ArrayFrame:
    """As stored: chunks in their order."""
    return array


def _moved(array: ArrayFrame, target: ArraySchema, on_collision: str | Mapping[str, str], out_of_range: str) -> ArrayFrame:
    missing = set(target.fields) - set(array.schema.fields)
    if missing:
        raise ValueError(f"{array.schema.name} has no {sorted(missing)}")
    return ArrayFrame.from_table(array.df, target, on_collision, out_of_range)


def rechunk(array: ArrayFrame, target: ArraySchema, on_collision: str | Mapping[str, str] = "keep_bag", out_of_range: str = "drop") -> DataFrame:
    """Cells with the chunk_id of the target, dealt by it, unordered: one exchange."""
    cells = _moved(array, target, on_collision, out_of_range).df
    return cells.withColumn("chunk_id", chunk_id(target)).repartition("chunk_id")


def redim(array: ArrayFrame, target: ArraySchema, on_collision: str | Mapping[str, str] = "keep_bag", out_of_range: str = "drop") -> DataFrame:
    """rechunk(), and the cells of a chunk in row-major order."""
    return rechunk(array, target, on_collision, out_of_range).sortWithinPartitions("chunk_id", *target.dim_names)


def hash_units(array: ArrayFrame, keys: list[str], n: int, fn: str = "portable") -> DataFrame:
    """Cells with the bucket of their keys: unordered and without dimensions. Null keys share bucket 0; they match nothing."""
    columns = [F.col(k) for k in keys]
    hashed: Column = portable_hash(*columns) if fn == "portable" else F.xxhash64(*columns)
    return array.df.withColumn("bucket", F.coalesce(F.pmod(hashed, F.lit(n)), F.lit(0)).cast("bigint"))


def sort_cells(cells: DataFrame, schema: ArraySchema) -> DataFrame:
    """Row-major order inside the chunks that the partitions hold."""
    return cells.withColumn("chunk_id", chunk_id(schema)).sortWithinPartitions("chunk_id", *schema.dim_names)


REORGANISE = {"scan": scan, "redim": redim, "rechunk": rechunk, "hash": hash_units}
