"""Reading and writing arrays and tables; a catalog of arrays and their statistics."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..array import ArrayFrame
from ..functions.address import chunk_id
from ..plans.predicate import dim_of
from ..schema import ArraySchema, Dim, parse_schema

FORMATS = ("parquet", "orc", "json", "csv", "text")


def write_table(df: DataFrame, path: str, format_: str = "parquet", mode: str = "errorifexists") -> None:
    writer = df.write.mode(mode).format(format_)
    if format_ == "csv":
        writer = writer.option("header", True)
    writer.save(path)


def read_table(spark: SparkSession, path: str, format_: str = "parquet", schema: str | None = None) -> DataFrame:
    reader = spark.read.format(format_)
    if format_ == "csv":
        reader = reader.option("header", True)
    return (reader.schema(schema) if schema else reader).load(path)


def write_array(array: ArrayFrame, path: str, partitions: int | None = None) -> None:
    """Cells clustered by chunk, so that a box reads few files and row groups. The schema is kept in a column's metadata."""
    cells = array.df.withColumn("chunk_id", chunk_id(array.schema))
    ranged = cells.repartitionByRange(*([partitions] if partitions else []), "chunk_id").sortWithinPartitions("chunk_id", *array.schema.dim_names)
    ranged.withMetadata("chunk_id", {"array": str(array.schema)}).write.parquet(path)


def read_array(spark: SparkSession, path: str) -> ArrayFrame:
    df = spark.read.parquet(path)
    schema = parse_schema(df.schema["chunk_id"].metadata["array"])
    return ArrayFrame(schema, df.drop("chunk_id"))


def save_bucketed(array: ArrayFrame, name: str, buckets: int) -> None:
    """A table bucketed and sorted by chunk: two arrays saved alike are joined without an exchange."""
    cells = array.df.withColumn("ck", chunk_id(array.schema))
    cells.write.mode("overwrite").bucketBy(buckets, "ck").sortBy("ck", *array.schema.dim_names).saveAsTable(name)


def bucket_join(spark: SparkSession, left: str, right: str, dims: list[str]) -> DataFrame:
    """The scan plan: the chunk is the only join key, equal dimensions are a condition on its pairs of cells."""
    a, b = spark.table(left).hint("merge"), spark.table(right)
    on = a["ck"] == b["ck"]
    for d in dims:
        on &= (a[d] <= b[d]) & (a[d] >= b[d])
    return a.join(b, on).select(*(a[d] for d in dims), a["v1"].alias("v1"), b["v1"].alias("v12"))


@dataclass
class ArrayCatalog:
    """Arrays by name, and their statistics once analysed."""

    arrays: dict[str, ArrayFrame] = field(default_factory=dict)
    stats: dict[str, dict] = field(default_factory=dict)

    def register(self, array: ArrayFrame) -> None:
        self.arrays[array.schema.name] = array
        array.df.createOrReplaceTempView(array.schema.name)

    def lookup(self, name: str) -> ArrayFrame:
        if name not in self.arrays:
            raise KeyError(f"no array {name}")
        return self.arrays[name]

    def analyze(self, name: str) -> dict:
        array = self.lookup(name)
        sizes = array.chunk_sizes().agg(F.count("*").alias("n_occupied"), F.coalesce(F.sum("n"), F.lit(0)).alias("n_cells")).first()
        fields = {r["field"]: r.asDict() for r in field_stats(array).collect()}
        whole = array.df.agg(*(F.percentile_approx(F.col(f).cast("double"), [0.25, 0.75]).alias(f) for f in array.schema.fields)).first()
        for f in fields:
            fields[f]["quartiles"] = whole[f]
        self.stats[name] = {"n_chunks": array.schema.n_chunks, **sizes.asDict(), "fields": fields}
        return self.stats[name]

    def dim(self, name: str, field_: str, chunks: int = 32) -> Dim:
        """A dimension for a field in even chunks, by the analysed statistics alone: what a join of attributes is given as extent."""
        stats = (self.stats.get(name) or self.analyze(name))["fields"][field_]
        return dim_of(field_, stats["lo"], stats["hi"], stats["quartiles"], chunks)


def histogram(df: DataFrame, column: str, bins: int) -> DataFrame:
    """(bin, n): values in bins of even width from the least to the greatest; nulls are in none. Two passes, one of them partial sums."""
    ends = F.broadcast(df.agg(F.min(column).cast("double").alias("_lo"), F.max(column).cast("double").alias("_hi")))
    width = F.greatest((F.col("_hi") - F.col("_lo")) / F.lit(bins), F.lit(1e-12))
    own = F.least(F.floor((F.col(column) - F.col("_lo")) / width), F.lit(bins - 1)).cast("int")
    return df.where(F.col(column).isNotNull()).crossJoin(ends).groupBy(own.alias("bin")).agg(F.count("*").alias("n"))


def field_stats(array: ArrayFrame) -> DataFrame:
    """(field, kind, lo, hi, ndv, null_n): one row a field, numbers as doubles; ndv is approximate. One scan."""
    aggregates = []
    for f in array.schema.fields:
        c = F.col(f)
        aggregates.append(F.struct(F.lit(f).alias("field"), F.lit("D" if f in array.schema.dim_names else "A").alias("kind"), F.min(c).cast("double").alias("lo"), F.max(c).cast("double").alias("hi"), F.approx_count_distinct(c).alias("ndv"), F.count_if(c.isNull()).alias("null_n")))
    return array.df.agg(F.array(*aggregates).alias("s")).select(F.explode("s").alias("s")).select("s.*")


__all__ = ["ArrayCatalog", "ArraySchema", "FORMATS", "bucket_join", "field_stats", "histogram", "read_array", "read_table", "save_bucketed", "write_array", "write_table"]
