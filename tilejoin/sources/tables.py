"""The given tables, and the arrays that the workloads make of them; each with the SQL that makes the same cells."""

from __future__ import annotations

from functools import lru_cache
from math import ceil, sqrt

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..array import ArrayFrame
from ..functions.address import h1, h1_sql, h2, h2_sql, rank_of, rank_sql, zipf_bounds
from ..schema import ArraySchema, Attr, Dim

#: Grids of the workloads: 32 x 32 units of 64 x 64 cells or more, and 91 x 46 units of four degrees with both ends.
SIDE, CELL, LON, LAT = 32, 64, 91, 46
TRACK_ALPHA = 1.225


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@lru_cache(maxsize=64)
def _rows(spark_id: int, sf_dir: str, name: str) -> int:
    return table(SparkSession.active(), sf_dir, name).count()


def rows(spark: SparkSession, sf_dir: str, name: str) -> int:
    """Rows of a table, from the files' footers."""
    return _rows(id(spark), sf_dir, name)


def _dim(name: str, n: int, chunks: int = SIDE) -> Dim:
    return Dim(name, 0, max(n, 1) - 1, -(-max(n, 1) // chunks))


def grid(spark: SparkSession, sf_dir: str, flag: str) -> ArrayFrame:
    """Lines of one status on parts x suppliers: quantity, price in cents, lines."""
    dims = (_dim("i", rows(spark, sf_dir, "part")), _dim("j", rows(spark, sf_dir, "supplier")))
    schema = ArraySchema(f"grid_{flag.lower()}", dims, (Attr("v1"), Attr("v2"), Attr("n")))
    lines = table(spark, sf_dir, "lineitem").where(F.col("l_linestatus") == flag)
    keyed = lines.groupBy(F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("j"))
    return ArrayFrame(schema, keyed.agg(F.sum("l_quantity").cast("bigint").alias("v1"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("bigint")).alias("v2"), F.count("*").alias("n")))


def grid_sql(flag: str) -> str:
    return f"(select l_partkey as i, l_suppkey as j, cast(sum(l_quantity) as bigint) as v1, cast(sum(cast(round(l_extendedprice * 100) as bigint)) as bigint) as v2, count(*) as n from lineitem where l_linestatus = '{flag}' group by 1, 2)"


def lines(spark: SparkSession, sf_dir: str, flag: str) -> ArrayFrame:
    """Single lines of one status: a bag of cells with price in cents and discount in percent."""
    dims = (_dim("i", rows(spark, sf_dir, "part")), _dim("j", rows(spark, sf_dir, "supplier")))
    schema = ArraySchema(f"line_{flag.lower()}", dims, (Attr("v1"), Attr("v2")))
    cells = table(spark, sf_dir, "lineitem").where(F.col("l_linestatus") == flag)
    return ArrayFrame(schema, cells.select(F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("j"), F.round(F.col("l_extendedprice") * 100).cast("bigint").alias("v1"), F.round(F.col("l_discount") * 100).cast("bigint").alias("v2")), bag=True)


def lines_sql(flag: str) -> str:
    return f"(select l_partkey as i, l_suppkey as j, cast(round(l_extendedprice * 100) as bigint) as v1, cast(round(l_discount * 100) as bigint) as v2 from lineitem where l_linestatus = '{flag}')"


def dial(spark: SparkSession, sf_dir: str, which: int, sigma: float) -> ArrayFrame:
    """Orders in one dimension with a value that is spread over so many numbers that a join of the two has selectivity sigma."""
    n = rows(spark, sf_dir, "orders")
    m = max(1, round(n / (2 * sigma)))
    dim, hashed = ("i", h1) if which == 1 else ("j", h2)
    value = "v" if which == 1 else "w"
    schema = ArraySchema(f"ord{which}", (_dim(dim, n),), (Attr(value),))
    return ArrayFrame(schema, table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias(dim), F.pmod(hashed(F.col("o_orderkey")), F.lit(m)).alias(value)))


def dial_sql(which: int, sigma: float) -> str:
    dim, value, hashed = ("i", "v", h1_sql) if which == 1 else ("j", "w", h2_sql)
    m = f"(select greatest(1, cast(round(count(*) / (2 * {sigma})) as bigint)) from orders)"
    return f"(select o_orderkey as {dim}, ({hashed('o_orderkey')}) % {m} as {value} from orders)"


def _wide(spark: SparkSession, sf_dir: str) -> int:
    """Side of a skewed unit, so that a unit has a place for each line of the table: the fullest unit is not full."""
    return max(CELL, ceil(sqrt(rows(spark, sf_dir, "lineitem"))))


def wide_sql() -> str:
    return f"(select greatest({CELL}, cast(ceil(sqrt(count(*))) as bigint)) from lineitem)"


def skewed(spark: SparkSession, sf_dir: str, flag: str, alpha: float, adversarial: bool = False) -> ArrayFrame:
    """Lines dealt over 32 x 32 units by rank ** -alpha, a bag of one cell a line; the two statuses permute ranks differently unless adversarial."""
    side = _wide(spark, sf_dir)
    dims = (Dim("i", 0, SIDE * side - 1, side), Dim("j", 0, SIDE * side - 1, side))
    schema = ArraySchema(f"skew_{flag.lower()}", dims, (Attr("v1"),))
    key = F.col("l_orderkey") * 8 + F.col("l_linenumber")
    cells = table(spark, sf_dir, "lineitem").where(F.col("l_linestatus") == flag).select(rank_of(h1(key), zipf_bounds(SIDE * SIDE, alpha)).alias("r"), h2(key).alias("h"), F.col("l_quantity").cast("bigint").alias("v1"))
    factor, offset = _permuted(flag, adversarial)
    cells = cells.select(F.pmod(F.col("r") * factor + offset, F.lit(SIDE * SIDE)).alias("u"), "h", "v1")
    i = F.floor(F.col("u") / SIDE) * side + F.pmod("h", F.lit(side))
    j = F.pmod("u", F.lit(SIDE)) * side + F.pmod(F.floor(F.col("h") / side), F.lit(side))
    return ArrayFrame(schema, cells.select(i.cast("bigint").alias("i"), j.cast("bigint").alias("j"), "v1"), bag=True)


def _permuted(flag: str, adversarial: bool) -> tuple[int, int]:
    """Factor and offset of the permutation of ranks: odd factors; of the fuller units, only the fourth is the same for both statuses."""
    return (1009, 13) if adversarial or flag == "O" else (797, 649)


def skewed_sql(flag: str, alpha: float, adversarial: bool = False) -> str:
    key = "(l_orderkey * 8 + l_linenumber)"
    factor, offset = _permuted(flag, adversarial)
    ranked = f"select {rank_sql(h1_sql(key), zipf_bounds(SIDE * SIDE, alpha))} as r, {h2_sql(key)} as h, cast(l_quantity as bigint) as v1, {wide_sql()} as side from lineitem where l_linestatus = '{flag}'"
    unit = f"((r * {factor} + {offset}) % {SIDE * SIDE})"
    return f"(select cast({unit} // {SIDE} * side + h % side as bigint) as i, cast({unit} % {SIDE} * side + (h // side) % side as bigint) as j, v1 from ({ranked}))"


def skewed_lines(spark: SparkSession, sf_dir: str, flag: str, alpha: float) -> ArrayFrame:
    """A bag of lines whose first value is a Zipf rank (permuted by status), for hash units of uneven size."""
    key = F.col("l_orderkey") * 8 + F.col("l_linenumber")
    base = lines(spark, sf_dir, flag)
    rank = rank_of(h1(key), zipf_bounds(SIDE * SIDE, alpha))
    cells = table(spark, sf_dir, "lineitem").where(F.col("l_linestatus") == flag).select(F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("j"), F.pmod(rank * _permuted(flag, False)[0] + _permuted(flag, False)[1], F.lit(SIDE * SIDE)).alias("v1"), F.pmod(h2(key), F.lit(2000)).alias("v2"))
    return ArrayFrame(base.schema.renamed(f"skew_line_{flag.lower()}"), cells, bag=True)


def skewed_lines_sql(flag: str, alpha: float) -> str:
    key = "(l_orderkey * 8 + l_linenumber)"
    return f"(select l_partkey as i, l_suppkey as j, ({rank_sql(h1_sql(key), zipf_bounds(SIDE * SIDE, alpha))} * {_permuted(flag, False)[0]} + {_permuted(flag, False)[1]}) % {SIDE * SIDE} as v1, {h2_sql(key)} % 2000 as v2 from lineitem where l_linestatus = '{flag}')"


def _degrees(spark: SparkSession, sf_dir: str) -> tuple[Dim, Dim]:
    parts, supps = rows(spark, sf_dir, "part"), rows(spark, sf_dir, "supplier")
    return Dim("x", 0, parts - 1, -(-parts // LON)), Dim("y", 0, supps - 1, -(-supps // LAT))


def band(spark: SparkSession, sf_dir: str, which: int) -> ArrayFrame:
    """Lines by day of shipping, part and supplier. The second band measures prices and lacks one line in seventy."""
    x, y = _degrees(spark, sf_dir)
    source = table(spark, sf_dir, "lineitem")
    if which == 2:
        source = source.where(F.pmod(h1(F.col("l_orderkey")), F.lit(1000)) >= 15)
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("bigint")
    value = F.sum("l_quantity").cast("bigint") if which == 1 else F.sum(F.round(F.col("l_extendedprice") / 10).cast("bigint"))
    cells = source.groupBy(day.alias("t"), F.col("l_partkey").alias("x"), F.col("l_suppkey").alias("y")).agg(value.alias("refl"))
    return ArrayFrame(ArraySchema(f"band{which}", (Dim("t", 0, 4095, 4096), x, y), (Attr("refl"),)), cells)


def band_sql(which: int) -> str:
    value = "cast(sum(l_quantity) as bigint)" if which == 1 else "cast(sum(cast(round(l_extendedprice / 10) as bigint)) as bigint)"
    some = "" if which == 1 else f" where ({h1_sql('l_orderkey')}) % 1000 >= 15"
    return f"(select cast(date_diff('day', date '1995-01-01', cast(l_shipdate as date)) as bigint) as t, l_partkey as x, l_suppkey as y, {value} as refl from lineitem{some} group by 1, 2, 3)"


def tracks(spark: SparkSession, sf_dir: str) -> ArrayFrame:
    """Events on the bands' grid, most of them in a twentieth of its chunks."""
    x, y = _degrees(spark, sf_dir)
    rank = rank_of(h1(F.col("event_id")), zipf_bounds(LON * LAT, TRACK_ALPHA))
    drawn = table(spark, sf_dir, "events").select(F.pmod(rank * 1009, F.lit(LON * LAT)).alias("u"), h2(F.col("event_id")).alias("h"), "ts", "user_id", F.round(F.col("value") * 100).cast("bigint").alias("speed"))
    day = F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("bigint")
    cx = F.floor((F.floor(F.col("u") / LAT) * x.extent + F.pmod("h", F.lit(x.extent))) / LON)
    cy = F.floor((F.pmod("u", F.lit(LAT)) * y.extent + F.pmod(F.floor(F.col("h") / 1000), F.lit(y.extent))) / LAT)
    cells = drawn.select(day.alias("t"), cx.cast("bigint").alias("x"), cy.cast("bigint").alias("y"), F.col("user_id").cast("bigint").alias("ship"), "speed")
    return ArrayFrame(ArraySchema("tracks", (Dim("t", 0, 4095, 4096), x, y), (Attr("ship"), Attr("speed"))), cells, bag=True)


def tracks_sql() -> str:
    drawn = f"select ({rank_sql(h1_sql('event_id'), zipf_bounds(LON * LAT, TRACK_ALPHA))} * 1009) % {LON * LAT} as u, {h2_sql('event_id')} as h, ts, user_id, cast(round(value * 100) as bigint) as speed, (select count(*) from part) as np, (select count(*) from supplier) as ns from events"
    return f"(select cast(date_diff('day', date '2024-01-01', cast(ts as date)) as bigint) as t, cast((u // {LAT} * np + h % np) // {LON} as bigint) as x, cast((u % {LAT} * ns + (h // 1000) % ns) // {LAT} as bigint) as y, cast(user_id as bigint) as ship, speed from ({drawn}))"


def parts(spark: SparkSession, sf_dir: str) -> ArrayFrame:
    schema = ArraySchema("part_line", (_dim("p", rows(spark, sf_dir, "part")),), (Attr("size"), Attr("cents")))
    return ArrayFrame(schema, table(spark, sf_dir, "part").select(F.col("p_partkey").alias("p"), F.col("p_size").cast("bigint").alias("size"), F.round(F.col("p_retailprice") * 100).cast("bigint").alias("cents")))


def vectors(spark: SparkSession, sf_dir: str, most: int | None = None) -> ArrayFrame:
    """Embeddings as a dense array of vectors x components."""
    source = table(spark, sf_dir, "embeddings")
    if most is not None:
        source = source.where(F.col("vec_id") < most)
    n = most or rows(spark, sf_dir, "embeddings")
    schema = ArraySchema("vec", (Dim("vec_id", 0, n - 1, 64), Dim("comp", 0, 63, 16)), (Attr("x", "double"),))
    return ArrayFrame(schema, source.select("vec_id", F.posexplode("embedding").alias("comp", "x")).select("vec_id", F.col("comp").cast("bigint").alias("comp"), F.col("x").cast("double").alias("x")))
