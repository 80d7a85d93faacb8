"""Column expressions of cell addresses: chunk ordinals and ids, portable hashes, range units; and their SQL forms."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from ..schema import ArraySchema

#: The modulus and multipliers of the portable hashes: fixed values, the same in every engine, far from 64-bit overflow.
PRIME, M1, M2 = 1000003, 7919, 104729


def _div(value: Column, by: int) -> Column:
    """Integer division rounding down, for whole numbers of either sign."""
    return ((value - F.pmod(value, F.lit(by))) / F.lit(by)).cast("bigint")


def chunk_coords(schema: ArraySchema) -> list[Column]:
    return [_div(F.col(d.name).cast("bigint") - F.lit(d.lo), d.step).alias(f"ck_{d.name}") for d in schema.dims]


def chunk_id(schema: ArraySchema) -> Column:
    """The chunk's place in row-major order of chunks: the last dimension runs fastest."""
    out = F.lit(0).cast("bigint")
    for d in schema.dims:
        out = out * F.lit(d.chunks) + _div(F.col(d.name).cast("bigint") - F.lit(d.lo), d.step)
    return out


def chunk_id_sql(schema: ArraySchema) -> str:
    out = "0"
    for d in schema.dims:
        out = f"({out} * {d.chunks} + ({d.name} - ({d.lo})) // {d.step})"
    return f"cast({out} as bigint)"


def h1(key: Column) -> Column:
    k = F.pmod(key.cast("bigint"), F.lit(PRIME))
    return F.pmod(F.pmod(k * k, F.lit(PRIME)) * M1 + 13, F.lit(PRIME))


def h2(key: Column) -> Column:
    k = F.pmod(key.cast("bigint"), F.lit(PRIME))
    return F.pmod(F.pmod(k * k, F.lit(PRIME)) * M2 + 31 * k + 17, F.lit(PRIME))


def h1_sql(key: str) -> str:
    return f"((((({key}) % {PRIME}) * (({key}) % {PRIME})) % {PRIME}) * {M1} + 13) % {PRIME}"


def h2_sql(key: str) -> str:
    return f"((((({key}) % {PRIME}) * (({key}) % {PRIME})) % {PRIME}) * {M2} + 31 * (({key}) % {PRIME}) + 17) % {PRIME}"


def portable_hash(*keys: Column) -> Column:
    """Several whole-number keys, one after the other."""
    out = h1(keys[0])
    for k in keys[1:]:
        out = h1(out * 31 + F.pmod(k.cast("bigint"), F.lit(PRIME)))
    return out


def portable_hash_sql(*keys: str) -> str:
    out = h1_sql(keys[0])
    for k in keys[1:]:
        out = h1_sql(f"({out}) * 31 + ({k}) % {PRIME}")
    return out


def range_unit(column: Column, splits: list) -> Column:
    """How many of the ascending split points are not above the value."""
    return sum((F.when(column >= F.lit(s), 1).otherwise(0) for s in splits), F.lit(0)).cast("bigint")


def register_array_functions(spark: SparkSession) -> None:
    """SQL functions that the optimizer inlines: tile_div, tile_hash, tile_bucket, tile_chunk2."""
    for text in (
        "tile_div(v bigint, lo bigint, step bigint) RETURNS bigint RETURN floor((v - lo) / step)",
        f"tile_hash(k bigint) RETURNS bigint RETURN pmod(pmod(pmod(k, {PRIME}) * pmod(k, {PRIME}), {PRIME}) * {M1} + 13, {PRIME})",
        "tile_bucket(k bigint, n bigint) RETURNS bigint RETURN pmod(tile_hash(k), n)",
        "tile_chunk2(i bigint, ilo bigint, istep bigint, j bigint, jlo bigint, jstep bigint, jchunks bigint) RETURNS bigint RETURN tile_div(i, ilo, istep) * jchunks + tile_div(j, jlo, jstep)",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")


def zipf_bounds(units: int, alpha: float, total: int = PRIME) -> list[int]:
    """Where ranks end if `total` values are dealt by rank ** -alpha: ascending, the last is total."""
    weights = [(r + 1) ** -alpha for r in range(units)]
    whole, run, out = sum(weights), 0.0, []
    for w in weights:
        run += w
        out.append(round(total * run / whole))
    out[-1] = total
    return out


def rank_of(value: Column, bounds: list[int]) -> Column:
    """How many bounds are not above the value: bisection of a constant array, so ranks by the thousand cost ten steps a row."""
    array = F.expr(f"cast(split('{','.join(map(str, bounds))}', ',') as array<bigint>)")
    sizes = F.array(*(F.lit(1 << s) for s in reversed(range(len(bounds).bit_length()))))
    return F.aggregate(sizes, F.lit(0), lambda low, s: F.when((low + s <= len(bounds)) & (F.get(array, low + s - 1) <= value), low + s).otherwise(low)).cast("bigint")


def rank_sql(value: str, bounds: list[int]) -> str:
    values = ", ".join(map(str, bounds))
    return f"cast(len(list_filter([{values}], lambda b: b <= {value})) as bigint)"
