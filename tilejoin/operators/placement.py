"""Home sites of cells: where an array lies before it is joined. A site is a number from 0 to k - 1."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..array import ArrayFrame
from ..functions.address import PRIME, chunk_id, chunk_id_sql, portable_hash, portable_hash_sql


@dataclass(frozen=True)
class Placement:
    """kind: round_robin, block, shifted (by `shift`), hash, zipf (`alpha`), partition, file."""

    kind: str = "round_robin"
    shift: int = 0
    alpha: float = 1.0

    def site(self, array: ArrayFrame, k: int) -> Column:
        schema = array.schema
        if self.kind in ("round_robin", "shifted"):
            return F.pmod(chunk_id(schema) + self.shift, F.lit(k)).cast("int")
        if self.kind == "block":
            return F.floor(chunk_id(schema) / F.lit(-(-schema.n_chunks // k))).cast("int")
        if self.kind == "hash":
            return F.pmod(portable_hash(*map(F.col, schema.dim_names)), F.lit(k)).cast("int")
        if self.kind == "zipf":
            drawn = portable_hash(*map(F.col, schema.dim_names))
            return sum((F.when(drawn >= b, 1).otherwise(0) for b in self.bounds(k)), F.lit(0)).cast("int")
        if self.kind == "partition":
            return F.pmod(F.spark_partition_id(), F.lit(k)).cast("int")
        if self.kind == "file":
            return F.pmod(F.xxhash64(F.input_file_name()), F.lit(k)).cast("int")
        raise ValueError(f"unknown placement {self.kind}")

    def bounds(self, k: int) -> list[int]:
        """Where hash values pass to the next site, so that site r gets a share of (r + 1) ** -alpha."""
        weights = [(r + 1) ** -self.alpha for r in range(k)]
        return [round(PRIME * sum(weights[: r + 1]) / sum(weights)) for r in range(k - 1)]

    def site_sql(self, array_schema, k: int) -> str:
        if self.kind in ("round_robin", "shifted"):
            return f"cast(({chunk_id_sql(array_schema)} + {self.shift}) % {k} as int)"
        if self.kind == "block":
            return f"cast({chunk_id_sql(array_schema)} // {-(-array_schema.n_chunks // k)} as int)"
        drawn = portable_hash_sql(*array_schema.dim_names)
        if self.kind == "hash":
            return f"cast({drawn} % {k} as int)"
        if self.kind == "zipf":
            return "cast(" + " + ".join(f"case when {drawn} >= {b} then 1 else 0 end" for b in self.bounds(k)) + " as int)"
        raise ValueError(f"no SQL for placement {self.kind}")


def place(array: ArrayFrame, placement: Placement, k: int) -> DataFrame:
    """Cells with _site. Narrow: nothing moves."""
    return array.df.withColumn("_site", placement.site(array, k))
