"""Relational surroundings: scans, filters, joins, aggregates, windows, sets and functions over the given tables and arrays.

Each query has the SQL that must give the same rows. Where a DataFrame says no more than SQL would, the query is SQL on both sides.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .array import ArrayFrame
from .functions.address import PRIME, chunk_id, h1, h1_sql, register_array_functions
from .functions.udfs import expand_box, gini, row_major_rank
from .operators import reorganise
from .operators.execute import band_join, covariance, shuffle_join
from .operators.order import ranked
from .operators.placement import Placement
from .operators.units import drop_one_sided, map_slices, slice_stats
from .plans.predicate import JoinPredicate, default_output
from .schema import ArraySchema, Attr, Dim
from .sources import tables as T
from .sources.io import bucket_join, histogram, save_bucketed

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def add(name: str, sql: str | None) -> Callable[[Query], Query]:
    def put(query: Query) -> Query:
        QUERIES[name] = query
        if sql:
            ORACLES[name] = sql
        return query

    return put


def both(name: str, sql: str, spark_sql: str | None = None) -> None:
    """A query that is SQL on both sides; the tables are named in it."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        text = spark_sql or sql
        used = {t: T.table(spark, sf_dir, t) for t in TABLES if f"{{{t}}}" in text}
        return spark.sql(text, **used)

    QUERIES[name] = query
    ORACLES[name] = sql.replace("{", "").replace("}", "")


# Scans, projections, predicates.

both("q_scan_prune", "select l_orderkey, l_quantity from {lineitem} where l_shipdate < timestamp '1996-01-01 00:00:00'", "select l_orderkey, l_quantity from {lineitem} where l_shipdate < timestamp_ntz '1996-01-01 00:00:00'")
both("q_filter_cmp", "select o_orderkey, o_totalprice from {orders} where o_totalprice >= 1000 and o_totalprice < 20000")
both("q_filter_in", "select o_orderkey, o_orderpriority from {orders} where o_orderpriority in ('1-URGENT', '2-HIGH') and not o_orderstatus = 'F'")
both("q_filter_like", "select p_partkey, p_name from {part} where p_name like '%a%' or p_type like 'S%'")
both("q_filter_null", "select d.doc_id from {documents} d left join {labels} l on d.doc_id = l.doc_id where l.quality is null")
both("q_distinct_cells", "select distinct l_partkey, l_suppkey from {lineitem}")


@add("q_project", "select l_orderkey, l_linenumber, cast(round(l_extendedprice * 100) as bigint) as cents, cast(date_diff('day', date '1995-01-01', cast(l_shipdate as date)) as bigint) as day, lower(l_returnflag) as flag from lineitem")
def _project(spark: SparkSession, sf_dir: str) -> DataFrame:
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("bigint")
    return T.table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * 100).cast("bigint").alias("cents"), day.alias("day"), F.lower("l_returnflag").alias("flag"))


# Arrays: addresses, chunks, placement, reorganisation.

_STEP_I, _STEP_J = "(((select count(*) from part) + 31) // 32)", "(((select count(*) from supplier) + 31) // 32)"
_CHUNKS_J = f"(((select count(*) from supplier) + {_STEP_J} - 1) // {_STEP_J})"
_CHUNK = f"cast((i // {_STEP_I}) * {_CHUNKS_J} + j // {_STEP_J} as bigint)"


@add("q_box", f"select i, j, v1 from {T.grid_sql('O')} where i between 100 and 400 and j between 10 and 30")
def _box(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.grid(spark, sf_dir, "O").between({"i": 100, "j": 10}, {"i": 400, "j": 30}).df.select("i", "j", "v1")


@add("q_chunk_ids", f"select i, j, cast(i // {_STEP_I} as bigint) as ck_i, cast(j // {_STEP_J} as bigint) as ck_j, {_CHUNK} as chunk_id from {T.grid_sql('O')}")
def _chunk_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.grid(spark, sf_dir, "O").chunked().select("i", "j", "ck_i", "ck_j", "chunk_id")


@add("q_chunk_sizes", f"select {_CHUNK} as chunk_id, count(*) as n from {T.grid_sql('O')} group by 1")
def _chunk_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.grid(spark, sf_dir, "O").chunk_sizes()


def _ranked(cells: DataFrame, *order: str) -> DataFrame:
    return cells.withColumn("place", F.row_number().over(Window.partitionBy("chunk_id").orderBy(*order)))


_RANKED = f"select i, j, v1, {_CHUNK} as chunk_id, cast(row_number() over (partition by {_CHUNK} order by i, j) as int) as place from {T.grid_sql('O')}"


_STEPS = "((select count(*) from part) + 31) // 32", "((select count(*) from supplier) + 31) // 32"


@add("q_row_major", f"select i, j, i % ({_STEPS[0]}) * ({_STEPS[1]}) + j % ({_STEPS[1]}) as place from {T.grid_sql('O')}")
def _row_major(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _ranked(T.grid(spark, sf_dir, "O").row_major(), "i", "j").select("i", "j", "v1", "chunk_id", "place")


@add("q_sort_cells", _RANKED)
def _sort_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    array = T.grid(spark, sf_dir, "O")
    return _ranked(reorganise.sort_cells(array.df, array.schema), "i", "j").select("i", "j", "v1", "chunk_id", "place")


@add("q_chunk_vector", f"select {_CHUNK} as chunk_id, list(v1 order by i, j) as vector from {T.grid_sql('O')} group by 1")
def _chunk_vector(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.grid(spark, sf_dir, "O").chunk_vector("v1")


@add("q_field_stats", f"select 'i' as field, cast(min(i) as double) as lo, cast(max(i) as double) as hi, count(*) - count(i) as null_n from {T.grid_sql('O')} union all select 'v1', min(v1), max(v1), count(*) - count(v1) from {T.grid_sql('O')}")
def _field_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sources.io import field_stats

    return field_stats(T.grid(spark, sf_dir, "O")).where("field in ('i', 'v1')").select("field", "lo", "hi", "null_n")


_GRID = ArraySchema("g", (Dim("i", 0, 1, 1), Dim("j", 0, 1, 1)), ())
for _kind in ("round_robin", "block", "shifted", "hash", "zipf"):
    _place = Placement(_kind, shift=3, alpha=1.0) if _kind != "round_robin" else Placement("round_robin")
    if _kind in ("hash", "zipf"):
        _site = _place.site_sql(_GRID, 4)
    elif _kind == "block":
        _site = f"cast({_CHUNK} // ((((select count(*) from part) + {_STEP_I} - 1) // {_STEP_I} * {_CHUNKS_J} + 3) // 4) as int)"
    else:
        _site = f"cast(({_CHUNK} + {_place.shift}) % 4 as int)"

    @add(f"q_place_{_kind}", f"select {_site} as _site, count(*) as n from {T.grid_sql('O')} group by 1")
    def _placed(spark: SparkSession, sf_dir: str, p: Placement = _place) -> DataFrame:
        array = T.grid(spark, sf_dir, "O")
        return array.df.groupBy(p.site(array, 4).alias("_site")).agg(F.count("*").alias("n"))


def _target(spark: SparkSession, sf_dir: str, kind: str) -> ArraySchema:
    i, j = T.grid(spark, sf_dir, "O").schema.dims
    if kind == "grid":
        return ArraySchema("coarse", (Dim("i", 0, i.hi, 100), Dim("j", 0, j.hi, 10)), (Attr("v1"),))
    if kind == "attr":
        return ArraySchema("by_n", (Dim("n", 0, 99, 1), Dim("j", 0, j.hi, 10)), (Attr("i"), Attr("v1")))
    return ArraySchema("by_i", (Dim("i", 0, i.hi, 100),), (Attr("j"), Attr("v1")))


for _name, _kind, _moved, _order, _id in (
    ("q_redim", "grid", reorganise.redim, ("i", "j"), "cast((i // 100) * (((select count(*) from supplier) + 9) // 10) + j // 10 as bigint)"),
    ("q_redim_attr", "attr", reorganise.redim, ("n", "j", "i"), "cast(n * (((select count(*) from supplier) + 9) // 10) + j // 10 as bigint)"),
    ("q_redim_dim", "dim", reorganise.redim, ("i", "j"), "cast(i // 100 as bigint)"),
    ("q_rechunk", "grid", reorganise.rechunk, ("i", "j"), "cast((i // 100) * (((select count(*) from supplier) + 9) // 10) + j // 10 as bigint)"),
):
    _fields = "n, j, i, v1" if _kind == "attr" else "i, j, v1"

    @add(_name, f"select {_fields}, {_id} as chunk_id, cast(row_number() over (partition by {_id} order by {', '.join(_order)}) as int) as place from {T.grid_sql('O')}")
    def _reorganised(spark: SparkSession, sf_dir: str, kind: str = _kind, move=_moved, order: tuple = _order, fields: str = _fields) -> DataFrame:
        cells = move(T.grid(spark, sf_dir, "O"), _target(spark, sf_dir, kind))
        return _ranked(cells, *order).select(*fields.split(", "), "chunk_id", "place")


@add("q_hash_units", f"select cast(({h1_sql('v1')}) % 64 as bigint) as bucket, count(*) as n, cast(sum(v1) as bigint) as v from {T.grid_sql('O')} group by 1")
def _hash_units(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reorganise.hash_units(T.grid(spark, sf_dir, "O"), ["v1"], 64).groupBy("bucket").agg(F.count("*").alias("n"), F.sum("v1").alias("v"))


_VEC = "(select vec_id, unnest(range(64)) as comp, cast(unnest(embedding) as double) as x from embeddings)"


@add("q_transpose", f"select cast(comp as bigint) as comp, vec_id, round(x, 6) as x from {_VEC}")
def _transpose(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.vectors(spark, sf_dir).transpose().df.select("comp", "vec_id", F.round("x", 6).alias("x"))


_STEPS = "((select count(*) from part) + 31) // 32", "((select count(*) from supplier) + 31) // 32"


@add("q_row_major", f"select i, j, i % ({_STEPS[0]}) * ({_STEPS[1]}) + j % ({_STEPS[1]}) as place from {T.grid_sql('O')}")
def _row_major(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The place of each cell among all coordinates of its chunk."""
    cells = T.grid(spark, sf_dir, "O")
    return cells.df.select("i", "j", row_major_rank(cells.schema).alias("place"))


@add("q_histogram", "with e as (select cast(min(l_extendedprice) as double) as lo, cast(max(l_extendedprice) as double) as hi from lineitem) select cast(least(floor((l_extendedprice - lo) / ((hi - lo) / 32)), 31) as int) as bin, count(*) as n from lineitem, e group by 1")
def _histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return histogram(T.table(spark, sf_dir, "lineitem"), "l_extendedprice", 32)


@add("q_matmul", f"select a.vec_id as r, b.vec_id as c, round(sum(a.x * b.x), 4) as p from {_VEC} a join {_VEC} b on a.comp = b.comp where a.vec_id < 20 and b.vec_id < 20 group by 1, 2")
def _matmul(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The products of the first twenty vectors with each other: a small matrix by request."""
    some = T.vectors(spark, sf_dir, 20)
    return some.matmul(some.transpose(), "x").df.select("r", "c", F.round("p", 4).alias("p"))


@add("q_covariance", "select 'quantity' as x, 'quantity' as y, round(covar_samp(q, q), 4) as cov from (select l_quantity as q, cast(round(l_discount * 100) as bigint) as d from lineitem) union all select 'quantity', 'disc', round(covar_samp(q, d), 4) from (select l_quantity as q, cast(round(l_discount * 100) as bigint) as d from lineitem) union all select 'disc', 'disc', round(covar_samp(d, d), 4) from (select cast(round(l_discount * 100) as bigint) as d from lineitem)")
def _covariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = T.table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_quantity").alias("quantity"), F.round(F.col("l_discount") * 100).cast("bigint").alias("disc"))
    array = ArrayFrame(ArraySchema("x", (Dim("o", 0, 1 << 40, 1),), (Attr("quantity", "double"), Attr("disc"))), cells, bag=True)
    return covariance(array, ["quantity", "disc"]).select("x", "y", F.round("cov", 4).alias("cov"))


@add("q_regrid", f"select cast(i // 8 as bigint) as i, cast(j // 8 as bigint) as j, cast(sum(v1) as bigint) as v, count(*) as n from {T.grid_sql('O')} group by 1, 2")
def _regrid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.grid(spark, sf_dir, "O").regrid(8, v=F.sum("v1"), n=F.count("*"))


@add("q_movavg", f"select i, j, round(avg(v1) over (partition by i order by j range between 2 preceding and 2 following), 6) as a from {T.grid_sql('O')}")
def _movavg(spark: SparkSession, sf_dir: str) -> DataFrame:
    near = Window.partitionBy("i").orderBy("j").rangeBetween(-2, 2)
    return T.grid(spark, sf_dir, "O").df.select("i", "j", F.round(F.avg("v1").over(near), 6).alias("a"))


@add("q_semijoin_units", f"select side, count(*) as n from (select 'l' as side from {T.grid_sql('O')} a where {_CHUNK} in (select {_CHUNK} from {T.grid_sql('F')}) union all select 'r' from {T.grid_sql('F')} b where {_CHUNK} in (select {_CHUNK} from {T.grid_sql('O')})) group by side")
def _semijoin_units(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .operators.units import UnitSpec

    a, b = T.grid(spark, sf_dir, "O"), T.grid(spark, sf_dir, "F")
    spec = UnitSpec("chunk", chunk_id(a.schema), chunk_id(b.schema), a.schema.n_chunks)
    left, right = map_slices(a.df.withColumn("_site", F.lit(0)), b.df.withColumn("_site", F.lit(0)), spec, [])
    left, right = drop_one_sided(left, right, slice_stats(left, right))
    return left.select(F.lit("l").alias("side")).unionAll(right.select(F.lit("r").alias("side"))).groupBy("side").agg(F.count("*").alias("n"))


def _default_sql(fields: str, on: str) -> str:
    """SQL of (place, field, kind, lo, hi) of the fields of a default output, each as 'place:name:kind'."""
    rows = " union all ".join(f"select {p} as place, '{f}' as field, '{k}' as kind, min({f}) as lo, max({f}) as hi from cells" for p, f, k in (x.split(":") for x in fields.split()))
    return f"with cells as (select * from {T.dial_sql(1, 1.0)} a join {T.dial_sql(2, 1.0)} b on {on}) {rows}"


@add("q_default_dd", _default_sql("0:i:D 1:v:A 2:w:A", "a.i = b.j"))
def _default_dd(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _default(spark, sf_dir, ("i", "j"), algo="merge")


@add("q_default_aa", _default_sql("0:i:D 1:j:D 2:v:A", "a.v = b.w"))
def _default_aa(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _default(spark, sf_dir, ("v", "w"), algo="hash", buckets=1024)


def _default(spark: SparkSession, sf_dir: str, on: tuple[str, str], **options) -> DataFrame:
    """The fields that a join of orders has where no schema is asked for, and between which values its cells lie."""
    a, b = T.dial(spark, sf_dir, 1, 1.0), T.dial(spark, sf_dir, 2, 1.0)
    made = default_output(a.schema, b.schema, JoinPredicate((on,)))
    cells = shuffle_join(a, b, [on], **options).df
    ends = cells.agg(*(f(x).alias(f"{n}_{x}") for x in made.fields for n, f in (("lo", F.min), ("hi", F.max))))
    rows = [F.struct(F.lit(i).alias("place"), F.lit(f).alias("field"), F.lit("D" if f in made.dim_names else "A").alias("kind"), F.col(f"lo_{f}").alias("lo"), F.col(f"hi_{f}").alias("hi")) for i, f in enumerate(made.fields)]
    return ends.select(F.inline(F.array(*rows)))


@add("q_filter_array", f"select i, j, v1 from {T.grid_sql('F')} where v1 > 50")
def _filter_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.grid(spark, sf_dir, "F").where("v1 > 50").keep("v1").df


# Joins around the method.

_PRIORITY = "select o_orderpriority, count(*) as n, cast(sum(l_quantity) as bigint) as q from lineitem join orders on l_orderkey = o_orderkey group by 1"
for _name, _hint in (("broadcast", "broadcast"), ("shash", "shuffle_hash"), ("smj", "merge")):

    @add(f"q_join_{_name}", _PRIORITY)
    def _join(spark: SparkSession, sf_dir: str, hint: str = _hint) -> DataFrame:
        lines, orders = T.table(spark, sf_dir, "lineitem"), T.table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
        # A side is broadcast only if its rows are few enough, whatever is asked for.
        how = hint if hint != "broadcast" or T.rows(spark, sf_dir, "orders") <= 2_000_000 else "merge"
        joined = lines.join(orders.hint(how), lines["l_orderkey"] == orders["o_orderkey"])
        return joined.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("bigint").alias("q"))


both("q_join_theta", "select a.n_name as a, b.n_name as b from {nation} a join {nation} b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")
both("q_semi", "select d.doc_id, d.lang from {documents} d where exists (select 1 from {labels} l where l.doc_id = d.doc_id and l.quality = 1)")
both("q_anti", "select c.c_custkey from {customer} c where not exists (select 1 from {orders} o where o.o_custkey = c.c_custkey and o.o_orderstatus = 'F')")
both("q_left", "select c.c_custkey, count(o.o_orderkey) as n from {customer} c left join {orders} o on o.o_custkey = c.c_custkey and o.o_orderpriority = '1-URGENT' group by c.c_custkey")
both("q_full", "select coalesce(a.k, b.k) as k, a.n as a_n, b.n as b_n from (select o_custkey as k, count(*) as n from {orders} where o_orderstatus = 'F' group by 1) a full outer join (select o_custkey as k, count(*) as n from {orders} where o_orderstatus = 'O' group by 1) b on a.k = b.k")
both("q_multi", "select n_name, count(*) as n, cast(sum(l_quantity) as bigint) as q from {nation} join {supplier} on s_nationkey = n_nationkey join {lineitem} on l_suppkey = s_suppkey join {part} on p_partkey = l_partkey where p_size < 20 group by n_name")


@add("q_band", f"select a.i, b.j, a.v, b.w from {T.dial_sql(1, 0.01)} a join {T.dial_sql(2, 0.01)} b on abs(a.v - b.w) <= 3")
def _band(spark: SparkSession, sf_dir: str) -> DataFrame:
    return band_join(T.dial(spark, sf_dir, 1, 0.01), T.dial(spark, sf_dir, 2, 0.01), "v", "w", 3).select("i", "j", "v", "w")


@add("q_interval", "select b.event_id as buy, e.event_id as other from events b join events e on e.user_id = b.user_id and e.ts > b.ts - interval 10 minute and e.ts < b.ts and b.event_type = 'purchase'")
def _interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    # Ten-minute units of a user: a purchase meets its own unit and the one before.
    events = T.table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    unit, width = (lambda c: F.floor(c / 600_000_000)), 600_000_000
    buys = events.where("event_type = 'purchase'").select(F.col("event_id").alias("buy"), F.col("user_id").alias("u"), F.col("us").alias("at"), F.explode(F.array(unit(F.col("us")), unit(F.col("us")) - 1)).alias("unit"))
    near = events.select("event_id", "user_id", "us", unit(F.col("us")).alias("own"))
    on = (F.col("u") == F.col("user_id")) & (F.col("unit") == F.col("own")) & (F.col("us") > F.col("at") - width) & (F.col("us") < F.col("at"))
    return buys.join(near, on).select("buy", F.col("event_id").alias("other"))


@add("q_asof", "select e.event_id, max(p.ts) as last_buy from events e left join events p on p.user_id = e.user_id and p.event_type = 'purchase' and p.ts < e.ts where e.event_type <> 'purchase' group by e.event_id")
def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    earlier = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, -1)
    events = T.table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.col("ts").alias("t"), F.unix_micros(F.col("ts").cast("timestamp")).alias("ts"))
    last = F.max_by(F.when(F.col("event_type") == "purchase", F.col("t")), F.when(F.col("event_type") == "purchase", F.col("ts"))).over(earlier)
    return events.withColumn("last_buy", last).where("event_type <> 'purchase'").select("event_id", "last_buy")


@add("q_neighbour", f"select a.i, a.j, b.v1 - a.v1 as d from {T.grid_sql('O')} a join {T.grid_sql('O')} b on b.i = a.i + 1 and b.j = a.j")
def _neighbour(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = T.grid(spark, sf_dir, "O").df.select("i", "j", "v1")
    after = cells.select((F.col("i") - 1).alias("i"), "j", F.col("v1").alias("w"))
    return cells.join(after, ["i", "j"]).select("i", "j", (F.col("w") - F.col("v1")).alias("d"))


@add("q_bucket_join", f"select a.i, a.j, a.v1, b.v1 as v12 from {T.grid_sql('O')} a join {T.grid_sql('F')} b on a.i = b.i and a.j = b.j")
def _bucket_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    import zlib

    tag = f"{zlib.crc32(sf_dir.encode()):08x}"
    for flag in "OF":
        save_bucketed(T.grid(spark, sf_dir, flag), f"tile_grid_{flag.lower()}_{tag}", 8)
    return bucket_join(spark, f"tile_grid_o_{tag}", f"tile_grid_f_{tag}", ["i", "j"])


# Aggregates.

both("q_chunk_agg", "select l_suppkey % 10 as unit, l_linestatus, count(*) as n, cast(sum(l_quantity) as bigint) as q from {lineitem} group by 1, 2")
both("q_sort_agg", "select o_orderpriority, min(o_orderstatus) as lo, max(o_orderstatus) as hi from {orders} group by 1")
both("q_ndv", "select l_linestatus, count(distinct l_partkey) as parts, count(distinct l_suppkey) as supps from {lineitem} group by 1")
both("q_gsets", "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by grouping sets ((l_returnflag), (l_linestatus), ())")
both("q_cube", "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by cube (l_returnflag, l_linestatus)")
both("q_rollup", "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by rollup (l_returnflag, l_linestatus)")
both("q_regr", "select l_linestatus, round(regr_slope(l_extendedprice, l_quantity), 6) as slope, round(regr_r2(l_extendedprice, l_quantity), 6) as r2 from {lineitem} group by 1")
both("q_corr", "select l_linestatus, round(corr(l_quantity, l_discount), 6) as c, round(covar_samp(l_quantity, l_discount), 6) as s from {lineitem} group by 1")
both("q_quantile", "select l_linestatus, quantile_cont(l_quantity, 0.25) as q1, quantile_cont(l_quantity, 0.5) as q2, quantile_cont(l_quantity, 0.9) as q3 from {lineitem} group by 1", "select l_linestatus, percentile(l_quantity, 0.25) as q1, percentile(l_quantity, 0.5) as q2, percentile(l_quantity, 0.9) as q3 from {lineitem} group by 1")
both("q_hist", "select cast(floor(l_quantity / 5) as bigint) as bin, count(*) as n from {lineitem} group by 1")
both("q_max_by", "select l_suppkey, arg_max(l_orderkey * 8 + l_linenumber, l_extendedprice * 1000000 + l_orderkey * 8 + l_linenumber) as line from {lineitem} group by 1", "select l_suppkey, max_by(l_orderkey * 8 + l_linenumber, l_extendedprice * 1000000 + l_orderkey * 8 + l_linenumber) as line from {lineitem} group by 1")
both("q_count_if", "select l_returnflag, count_if(l_quantity > 25) as many, count_if(l_discount > 0.05) as cheap from {lineitem} group by 1")


@add("q_pivot", "select event_type, count(*) filter (where dayofmonth(ts) = 1) as d1, count(*) filter (where dayofmonth(ts) = 2) as d2, count(*) filter (where dayofmonth(ts) = 3) as d3 from events where dayofmonth(ts) <= 3 group by 1")
def _pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    days = T.table(spark, sf_dir, "events").select("event_type", F.dayofmonth("ts").alias("d")).where("d <= 3")
    wide = days.groupBy("event_type").pivot("d", [1, 2, 3]).count()
    return wide.select("event_type", *(F.coalesce(F.col(str(d)), F.lit(0)).alias(f"d{d}") for d in (1, 2, 3)))


@add("q_ndv_approx", None)
def _ndv_approx(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.table(spark, sf_dir, "lineitem").groupBy("l_linestatus").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


_SKEW_SIZES = f"select (i // {T.wide_sql()}) * {T.SIDE} + j // {T.wide_sql()} as chunk_id, count(*) as n from {T.skewed_sql('O', 1.0)} group by 1"


@add("q_gini", f"select round(sum((2 * r - m - 1) * n) / (max(m) * sum(n)), 6) as gini from (select cast(n as double) as n, row_number() over (order by n) as r, count(*) over () as m from ({_SKEW_SIZES}))")
def _gini(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.skewed(spark, sf_dir, "O", 1.0).chunk_sizes().agg(F.round(gini("n"), 6).alias("gini"))


# Windows, order, sets, subqueries.

_BY_CUSTOMER = "over (partition by o_custkey order by o_orderdate, o_orderkey)"
for _name, _f, _type in (("row_number", "row_number()", "int"), ("rank", "rank()", "int"), ("dense_rank", "dense_rank()", "int"), ("ntile", "ntile(3)", "int")):
    both(f"q_{_name}", f"select o_orderkey, cast({_f} {_BY_CUSTOMER} as {_type}) as x from {{orders}}")
both("q_percent_rank", f"select o_orderkey, round(percent_rank() {_BY_CUSTOMER}, 9) as p, round(cume_dist() {_BY_CUSTOMER}, 9) as c from {{orders}}")
both("q_lag_lead", f"select o_orderkey, lag(o_orderkey) {_BY_CUSTOMER} as before, lead(o_orderkey, 2) {_BY_CUSTOMER} as after from {{orders}}")
both("q_first_last", f"select o_orderkey, first_value(o_orderkey) {_BY_CUSTOMER} as f, last_value(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and unbounded following) as l from {{orders}}")
both("q_nth", "select o_orderkey, nth_value(o_orderkey, 2) over (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and unbounded following) as x from {orders}")
both("q_rows_frame", "select o_orderkey, count(*) over (partition by o_custkey order by o_orderdate, o_orderkey rows between 2 preceding and 1 following) as n, max(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey rows between 2 preceding and current row) as m from {orders}")
both("q_range_frame", "select l_orderkey, l_linenumber, count(*) over (partition by l_suppkey order by l_partkey range between 10 preceding and 10 following) as n from {lineitem}")
both("q_cumshare", "select s_suppkey, round(sum(n) over (order by n desc, s_suppkey rows unbounded preceding) / sum(n) over (), 9) as share from (select l_suppkey as s_suppkey, cast(count(*) as double) as n from {lineitem} group by 1)")


@add("q_sort", "select cast(row_number() over (order by o_totalprice desc, o_orderkey) as bigint) as place, o_orderkey from orders")
def _sort(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = T.table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    return ranked(orders, "o_totalprice", [F.desc("o_totalprice"), F.asc("o_orderkey")], descending=True).select("place", "o_orderkey")


both("q_topk", "select o_orderkey, o_totalprice from {orders} order by o_totalprice desc, o_orderkey limit 10")
both("q_topk_group", "select o_custkey, o_orderkey from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as r from {orders}) where r <= 3")
_CELLS = "select l_partkey as i, l_suppkey as j from {lineitem} where l_linestatus = "
both("q_union", f"{_CELLS}'O' union {_CELLS}'F'")
both("q_union_all", f"select i, count(*) as n from ({_CELLS}'O' union all {_CELLS}'F') group by i")
both("q_intersect", f"{_CELLS}'O' intersect {_CELLS}'F'")
both("q_intersect_all", f"{_CELLS}'O' intersect all {_CELLS}'F'")
both("q_except", f"{_CELLS}'O' except {_CELLS}'F'")
both("q_except_all", f"{_CELLS}'O' except all {_CELLS}'F'")
both("q_exists", "select c_custkey from {customer} where exists (select 1 from {orders} where o_custkey = c_custkey and o_orderpriority = '1-URGENT')")
both("q_scalar", "select o_orderkey from {orders} where o_totalprice > (select avg(o_totalprice) from {orders})")
both("q_cte", "with n as (select s_nationkey as k, count(*) as n from {supplier} group by 1), t as (select sum(n) as t from n) select k, n, round(cast(n as double) / t, 9) as share from n, t")

# Functions.

both("q_str", "select doc_id, length(text) as n, upper(lang) as head, split_part(source, 'c', 2) as part, regexp_extract(source, '([0-9]+)', 1) as num, concat_ws('/', lang, source) as path, trim(concat('  ', lang, ' ')) as t from {documents}".replace("length(text)", "cast(length(text) as int)"))
both("q_math", "select l_orderkey, l_linenumber, floor(l_quantity / 7) as f, ceil(l_quantity / 7) as c, round(power(l_quantity, 1.5), 4) as p, round(log2(l_quantity + 1), 6) as l, greatest(l_quantity, 20.0) as g, least(l_quantity, 20.0) as s, case when l_tax = 0 then null else round(l_discount / l_tax, 6) end as d from {lineitem}".replace("floor(l_quantity / 7)", "cast(floor(l_quantity / 7) as bigint)").replace("ceil(l_quantity / 7)", "cast(ceil(l_quantity / 7) as bigint)").replace("20.0", "cast(20 as double)"))
both("q_case", "select doc_id, case when n_chars < 500 then 'short' when n_chars < 3000 then 'middle' else 'long' end as size, coalesce(lang, '?') as lang, nullif(source, 'src0') as src from {documents}")


@add("q_date", "select event_id, cast(date_diff('day', date '2024-01-01', cast(ts as date)) as bigint) as day, date_trunc('hour', ts) as h, cast(hour(ts) as int) as hh, cast(dayofweek(ts) + 1 as int) as dow, ts + interval 90 minute as later from events")
def _date(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = T.table(spark, sf_dir, "events")
    day = F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("bigint")
    return e.select("event_id", day.alias("day"), F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("h"), F.hour("ts").alias("hh"), F.dayofweek("ts").alias("dow"), (F.col("ts") + F.expr("interval 90 minutes")).alias("later"))


@add("q_array", "select vec_id, round(list_sum(list_transform(embedding, lambda x: cast(x as double) * cast(x as double))), 4) as sq, round(cast(list_max(embedding) as double), 6) as top, cast(len(list_filter(embedding, lambda x: x > 0)) as int) as pos, round(cast(embedding[3] as double), 6) as third from embeddings")
def _array(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = F.transform("embedding", lambda x: x.cast("double"))
    square = F.aggregate(F.zip_with(v, v, lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x)
    return T.table(spark, sf_dir, "embeddings").select("vec_id", F.round(square, 4).alias("sq"), F.round(F.array_max(v), 6).alias("top"), F.size(F.filter(v, lambda x: x > 0)).alias("pos"), F.round(F.get(v, F.lit(2)), 6).alias("third"))


@add("q_map", "select l_linestatus, map_keys(m)[1] as k from (select l_linestatus, map([l_linestatus], [count(*)]) as m from lineitem group by 1)")
def _map(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = T.table(spark, sf_dir, "lineitem").groupBy("l_linestatus").agg(F.map_from_entries(F.array(F.struct(F.first("l_linestatus"), F.count("*")))).alias("m"))
    return counted.select("l_linestatus", F.get(F.map_keys("m"), F.lit(0)).alias("k"))


both("q_json", "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from {events}", "select event_id, cast(get_json_object(props, '$.k') as bigint) as k from {events}")


@add("q_hash", f"select o_orderkey, {h1_sql('o_orderkey')} as h, ({h1_sql('o_orderkey')}) % 64 as b from orders")
def _hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.table(spark, sf_dir, "orders").select("o_orderkey", h1(F.col("o_orderkey")).alias("h"), F.pmod(h1(F.col("o_orderkey")), F.lit(64)).alias("b"))


@add("q_sql_functions", f"select o_orderkey, cast(o_orderkey // 100 as bigint) as d, {h1_sql('o_orderkey')} as h, ({h1_sql('o_orderkey')}) % 64 as b from orders")
def _sql_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    register_array_functions(spark)
    return T.table(spark, sf_dir, "orders").selectExpr("o_orderkey", "tile_div(o_orderkey, 0, 100) as d", "tile_hash(o_orderkey) as h", "tile_bucket(o_orderkey, 64) as b")


@add("q_udtf_box", "select cast(i as bigint) as i, cast(j as bigint) as j from (select unnest(range(3, 8)) as i), (select unnest(range(0, 4)) as j)")
def _udtf_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    spark.udtf.register("expand_box", expand_box())
    return spark.sql("select i, j from expand_box(3, 7, 0, 3)")


# Windows of time, in the batch form of the streaming operators.


@add("q_tumble", "select event_type, cast(date_trunc('day', ts) as timestamp) as start, count(*) as n from events group by 1, 2")
def _tumble(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .streaming.streams import windowed_counts

    return windowed_counts(T.table(spark, sf_dir, "events"), "1 day").select("event_type", F.col("start").cast("timestamp_ntz").alias("start"), "n")


@add("q_slide", "select event_type, start, count(*) as n from (select event_type, unnest([time_bucket(interval 12 hour, ts, timestamp '2024-01-01 00:00:00'), time_bucket(interval 12 hour, ts, timestamp '2024-01-01 00:00:00') - interval 12 hour]) as start from events) group by 1, 2")
def _slide(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .streaming.streams import windowed_counts

    return windowed_counts(T.table(spark, sf_dir, "events"), "1 day", "12 hours").select("event_type", F.col("start").cast("timestamp_ntz").alias("start"), "n")


@add("q_session", "select user_id, min(ts) as start, count(*) as n from (select user_id, ts, sum(g) over (partition by user_id order by ts rows unbounded preceding) as s from (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end as g from events)) group by user_id, s")
def _session(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .streaming.streams import session_counts

    return session_counts(T.table(spark, sf_dir, "events"), "30 minutes").select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")


__all__ = ["ORACLES", "PRIME", "QUERIES"]


@add("q_array_sql", f"select a.i, a.j, a.v1 as mine, b.v1 as other from {T.grid_sql('O')} a join {T.grid_sql('F')} b on a.i = b.i and a.j = b.j where a.v1 > b.v1")
def _array_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .frontend import array_sql
    from .sources.io import ArrayCatalog

    catalog = ArrayCatalog()
    for flag in "OF":
        catalog.register(T.grid(spark, sf_dir, flag).keep("v1"))
    return array_sql(catalog, "SELECT i, j, v1 AS mine, v12 AS other FROM grid_o JOIN grid_f ON grid_o.i = grid_f.i AND grid_o.j = grid_f.j WHERE v1 > v12", algo="merge").df


@add("q_cross", "select c_custkey as i, cast(n_nationkey as bigint) as j from customer, nation where c_nationkey = n_regionkey")
def _cross(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers by nation against nations by region: the values of the two meet."""
    from .operators.execute import cross_arrays

    customers, nations = (T.rows(spark, sf_dir, name) for name in ("customer", "nation"))
    left = T.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("i"), F.col("c_nationkey").cast("bigint").alias("v"))
    right = T.table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("bigint").alias("j"), F.col("n_regionkey").cast("bigint").alias("w"))
    a, b = ArraySchema("l", (Dim("i", 0, customers - 1, 4096),), (Attr("v"),)), ArraySchema("r", (Dim("j", 0, nations - 1, 8),), (Attr("w"),))
    return cross_arrays(ArrayFrame(a, left), ArrayFrame(b, right), [("v", "w")]).select("i", "j")


for _how, _sql_how in (("left", "left join"), ("full", "full outer join")):

    @add(f"q_array_outer_{_how}", f"select a.i, b.i as i2, a.v1, b.v1 as v12 from {T.grid_sql('O')} a {_sql_how} {T.grid_sql('F')} b on a.i = b.i and a.j = b.j")
    def _array_outer(spark: SparkSession, sf_dir: str, how: str = _how) -> DataFrame:
        from .operators.execute import outer_join

        sides = [T.grid(spark, sf_dir, f).keep("v1") for f in "OF"]
        return outer_join(*sides, [("i", "i"), ("j", "j")], how).select("i", "i2", "v1", "v12")
