"""Sparse arrays as DataFrames: one row for each occupied cell, dimensions as long columns, attributes as any columns."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.address import chunk_coords, chunk_id
from .schema import ArraySchema, Attr, Dim


class CollisionError(ValueError):
    """Two cells at one coordinate."""


class RangeError(ValueError):
    """A coordinate outside its dimension."""


class ArrayFrame:
    """An immutable array: a schema and its occupied cells. A bag (cells that may share coordinates) says so."""

    def __init__(self, schema: ArraySchema, df: DataFrame, bag: bool = False):
        self.schema, self.df, self.bag = schema, df, bag

    @staticmethod
    def from_table(df: DataFrame, schema: ArraySchema, on_collision: str | Mapping[str, str] = "error", out_of_range: str = "error") -> "ArrayFrame":
        """Cells of a table that has the schema's fields. Cells with all attributes null are empty and left out; so are null coordinates.

        on_collision: 'error', 'keep_bag', or an aggregate for every attribute ('sum', 'min', 'max', 'count') or one by name.
        out_of_range: 'error' or 'drop'. Both checks of kind 'error' run a job.
        """
        cells = df.select(*(F.col(d.name).cast("bigint").alias(d.name) for d in schema.dims), *(F.col(a.name).cast(a.type).alias(a.name) for a in schema.attrs))
        for d in schema.dims:
            cells = cells.where(F.col(d.name).isNotNull())
        if schema.attrs:
            cells = cells.where(F.coalesce(*(F.when(F.col(a.name).isNotNull(), 1) for a in schema.attrs)).isNotNull())
        inside = F.lit(True)
        for d in schema.dims:
            inside &= F.col(d.name).between(d.lo, d.hi)
        if out_of_range == "error":
            if not cells.where(~inside).isEmpty():
                raise RangeError(f"cells outside {schema}")
        else:
            cells = cells.where(inside)
        if on_collision == "keep_bag" or not schema.dims:
            return ArrayFrame(schema, cells, bag=True)
        if on_collision == "error":
            out = ArrayFrame(schema, cells)
            out.assert_unique_cells()
            return out
        how = {a: on_collision for a in schema.attr_names} if isinstance(on_collision, str) else dict(on_collision)
        merged = cells.groupBy(*schema.dim_names).agg(*(getattr(F, how[a.name])(a.name).cast(a.type).alias(a.name) for a in schema.attrs))
        return ArrayFrame(schema, merged)

    @staticmethod
    def from_cells(spark: SparkSession, schema: ArraySchema, rows: list[tuple]) -> "ArrayFrame":
        return ArrayFrame(schema, spark.createDataFrame(rows, schema.struct()))

    def assert_unique_cells(self) -> None:
        if not self.df.groupBy(*self.schema.dim_names).count().where("count > 1").isEmpty():
            raise CollisionError(f"cells share coordinates in {self.schema.name}")

    def _with(self, df: DataFrame, schema: ArraySchema | None = None) -> "ArrayFrame":
        return ArrayFrame(schema or self.schema, df, self.bag)

    def chunked(self) -> DataFrame:
        """Cells with their chunk's ordinals and id."""
        return self.df.select("*", *chunk_coords(self.schema), chunk_id(self.schema).alias("chunk_id"))

    def row_major(self) -> DataFrame:
        """Cells with chunk_id, ordered within each partition by chunk and, in it, with the last dimension fastest."""
        cells = self.df.withColumn("chunk_id", chunk_id(self.schema))
        return cells.repartition("chunk_id").sortWithinPartitions("chunk_id", *self.schema.dim_names)

    def chunk_sizes(self) -> DataFrame:
        """(chunk_id, n) of the occupied chunks."""
        return self.df.groupBy(chunk_id(self.schema).alias("chunk_id")).agg(F.count("*").alias("n"))

    def chunk_vector(self, attr: str, chunk: int | None = None) -> DataFrame:
        """(chunk_id, vector): one attribute of each chunk in row-major order, as it would be stored."""
        cells = self.df.select(chunk_id(self.schema).alias("chunk_id"), F.struct(*self.schema.dim_names, F.col(attr).alias("_v")).alias("c"))
        if chunk is not None:
            cells = cells.where(F.col("chunk_id") == chunk)
        return cells.groupBy("chunk_id").agg(F.transform(F.sort_array(F.collect_list("c")), lambda c: c["_v"]).alias("vector"))

    def between(self, low: Mapping[str, int], high: Mapping[str, int]) -> "ArrayFrame":
        """The cells of a box, both ends included. Plain conditions on the dimensions: they reach the scan and skip row groups and files."""
        box = F.lit(True)
        for name in self.schema.dim_names:
            if name in low:
                box &= F.col(name) >= low[name]
            if name in high:
                box &= F.col(name) <= high[name]
        return self._with(self.df.where(box))

    def where(self, condition: Column | str) -> "ArrayFrame":
        return self._with(self.df.where(condition))

    def keep(self, *attrs: str) -> "ArrayFrame":
        kept = tuple(a for a in self.schema.attrs if a.name in attrs)
        return self._with(self.df.select(*self.schema.dim_names, *(a.name for a in kept)), replace(self.schema, attrs=kept))

    def with_attr(self, name: str, value: Column | str, type_: str = "bigint") -> "ArrayFrame":
        column = F.expr(value) if isinstance(value, str) else value
        attrs = (*(a for a in self.schema.attrs if a.name != name), Attr(name, type_))
        return self._with(self.df.withColumn(name, column.cast(type_)), replace(self.schema, attrs=attrs))

    def renamed(self, **names: str) -> "ArrayFrame":
        dims = tuple(replace(d, name=names.get(d.name, d.name)) for d in self.schema.dims)
        attrs = tuple(replace(a, name=names.get(a.name, a.name)) for a in self.schema.attrs)
        return self._with(self.df.withColumnsRenamed(names), replace(self.schema, dims=dims, attrs=attrs))

    def transpose(self) -> "ArrayFrame":
        dims = tuple(reversed(self.schema.dims))
        return self._with(self.df.select(*(d.name for d in dims), *self.schema.attr_names), replace(self.schema, dims=dims))

    def matmul(self, other: "ArrayFrame", attr: str, other_attr: str | None = None) -> "ArrayFrame":
        """Product of two 2-dimensional arrays over this one's last and the other's first dimension; products are summed as doubles."""
        (row, inner), (outer, column) = self.schema.dims, other.schema.dims
        left = self.df.select(F.col(row.name).alias("r"), F.col(inner.name).alias("x"), F.col(attr).cast("double").alias("a"))
        right = other.df.select(F.col(outer.name).alias("x"), F.col(column.name).alias("c"), F.col(other_attr or attr).cast("double").alias("b"))
        out = left.join(right, "x").groupBy("r", "c").agg(F.sum(F.col("a") * F.col("b")).alias("p"))
        return ArrayFrame(ArraySchema("product", (replace(row, name="r"), replace(column, name="c")), (Attr("p", "double"),)), out)

    def regrid(self, factor: int, **aggregates: Column) -> DataFrame:
        """Aggregates over a grid `factor` times coarser in every dimension."""
        keys = [((F.col(d.name) - d.lo - F.pmod(F.col(d.name) - d.lo, F.lit(factor))) / factor).cast("bigint").alias(d.name) for d in self.schema.dims]
        return self.df.groupBy(*keys).agg(*(c.alias(n) for n, c in aggregates.items()))


__all__ = ["ArrayFrame", "CollisionError", "Dim", "RangeError"]
