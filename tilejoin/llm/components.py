"""Connected components of a graph of links, by alternating star steps on tables in the shared folder."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ByteType, IntegerType, LongType, ShortType, StringType

from .common import materialize


def _smallest(edges: DataFrame) -> DataFrame:
    """m: the smallest of u and its neighbours v."""
    return edges.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    return both.join(_smallest(both), "u").where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = _smallest(down)
    moved = down.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
    return moved.union(low.select("u", F.col("m").alias("v"))).where("u <> v").distinct()


def _joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, component) of all links (u, v) of one task."""
    root: dict = {}

    def find(x):
        while root[x] != x:
            root[x] = x = root[root[x]]
        return x

    kind = None
    for batch in batches:
        kind = batch.column("u").type
        for u, v in zip(batch.column("u").to_pylist(), batch.column("v").to_pylist(), strict=True):
            u, v = find(root.setdefault(u, u)), find(root.setdefault(v, v))
            root[max(u, v)] = min(u, v)
    if root:
        nodes = list(root)
        yield pa.RecordBatch.from_arrays([pa.array(nodes, kind), pa.array(map(find, nodes), kind)], ["node", "component"])


def connected_components(links: DataFrame, a: str, b: str, rounds: int = 60, few: int = 0) -> DataFrame:
    """(node, component): component is the smallest node that links reach; nodes without links are not listed.

    Links of a node with itself and repeated links change nothing; links with a null end are left out. A hub is never gathered in
    a list: each step is a minimum by key and a join, whose skewed keys Spark splits. A round at least halves the distance to the centre.
    Up to `few` different links with whole numbers or strings as ends go to one task instead, which takes three short jobs whatever their form.
    """
    edges = links.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u <> v").distinct()
    edges = materialize(edges, "links")
    kinds = {f.dataType for f in edges.schema}
    if few and len(kinds) == 1 and isinstance(kind := kinds.pop(), (ByteType, ShortType, IntegerType, LongType, StringType)) and edges.count() <= few:
        return edges.repartition(1).mapInArrow(_joined, f"node {kind.simpleString()}, component {kind.simpleString()}")
    before = None
    for _ in range(rounds):
        edges = materialize(_small_star(_large_star(edges)), "star")
        now = edges.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0))).first()
        if now == before or now[0] == 0:
            break
        before = now
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    centres = edges.select("v").distinct()
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(centres.select("v", "v"))
