"""Token ids in ORC files: one row a document, in ascending order of ids.

ORC's integer run-length encoding packs the ids, its row indexes and Bloom filters on the document id let a lookup skip
stripes, and stripes are read in parallel. Files are ranges of ids, so the ids before a document are the totals of the
files before its own and the running total in its file.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import partitions, slices, whole_numbers
from .tokens import WordTokenizer

SCHEMA = "doc_id long, before long, n_tokens long, ids array<int>"


def write_tokens(docs: DataFrame, path: str, tokenizer: str, end_id: int = 1, id_col: str = "doc_id", text: str = "text", stripe_bytes: int = 64 << 20, index_rows: int = 1000, fpp: float = 0.01) -> None:
    """Writes SCHEMA rows; before: ids of the task's earlier rows. Null texts count as empty; null ids come first, rows of one id by text.

    Ids are whole numbers (ValueError otherwise). Other columns are not written. An empty table gives a folder without rows.
    """
    source = docs.select(whole_numbers(docs, id_col).alias("doc_id"), F.coalesce(F.col(f"`{text}`"), F.lit("")).alias("text"))
    ranged = source.repartitionByRange(partitions(docs.sparkSession), F.col("doc_id").asc()).sortWithinPartitions("doc_id", "text")
    end = end_id.to_bytes(4, "little")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, before = WordTokenizer.of(tokenizer).encode, 0
        for batch in slices(batches, "text"):
            ids = [encode(t) + end for t in batch.column("text").cast(pa.binary()).to_pylist()]
            counts = np.array([len(x) // 4 for x in ids], np.int64)
            ends = np.cumsum(counts)
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, ends], pa.int32()), pa.array(np.frombuffer(b"".join(ids), "<i4")))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(before + ends - counts), pa.array(counts), lists], ["doc_id", "before", "n_tokens", "ids"])
            before += int(ends[-1])

    options = {"orc.bloom.filter.columns": "doc_id", "orc.bloom.filter.fpp": str(fpp), "orc.stripe.size": str(stripe_bytes), "orc.row.index.stride": str(index_rows), "compression": "zstd"}
    ranged.mapInArrow(run, SCHEMA).write.options(**options).orc(path)


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids) of the files; start counts the ids of all documents before.

    A task may have written several files: a row's place in its file is told by the first row's `before`.
    """
    rows = spark.read.schema(SCHEMA).orc(path).withColumn("_file", F.col("_metadata.file_name"))
    files = rows.groupBy("_file").agg(F.sum("n_tokens").alias("_total"), F.min(F.struct("doc_id")).alias("_first"), F.min("before").alias("_begins"))
    # One row a file; their number is that of the writing tasks, not of documents.
    order = Window.orderBy("_first", F.regexp_extract("_file", r"part-(\d+)", 1), "_begins", "_file").rowsBetween(Window.unboundedPreceding, -1)
    offsets = files.select("_file", (F.coalesce(F.sum("_total").over(order), F.lit(0)) - F.col("_begins")).alias("_offset"))
    return rows.join(F.broadcast(offsets), "_file").select("doc_id", (F.col("_offset") + F.col("before")).alias("start"), "n_tokens", "ids")


def lookup(spark: SparkSession, path: str, doc_ids: list[int]) -> DataFrame:
    """Some documents' rows: the condition reaches the files, whose Bloom filters and row indexes skip the rest."""
    return spark.read.schema(SCHEMA).orc(path).where(F.col("doc_id").isin(doc_ids)).select("doc_id", "n_tokens", "ids")


def checksums(tokens: DataFrame) -> DataFrame:
    """read_tokens()'s rows with the unsigned CRC-32 of the ids (little-endian, 32 bits) in place of the ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("ids")
            values, offsets = np.ascontiguousarray(lists.values.to_numpy(zero_copy_only=False), "<i4"), lists.offsets.to_numpy()
            view = memoryview(values).cast("B")
            sums = [zlib.crc32(view[4 * a : 4 * b]) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]
            found = np.diff(offsets).astype(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("start"), pa.array(found), pa.array(sums, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return tokens.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
