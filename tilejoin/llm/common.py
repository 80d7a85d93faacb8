"""What the text operators share: tables, shared scratch space, words and Arrow batches."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ByteType, IntegerType, LongType, ShortType

#: Runs of anything but blank, tab, line feed, vertical tab, form feed and carriage return.
WORD = re.compile(r"[^\x20\x09-\x0D]+")
#: Characters at which str.split() parts, though WORD does not.
ODD_SPACE = re.compile("[\x1c-\x1f\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]")

_own_scratch: list[str] = []
#: Scratch tables of this process, with the threads that wrote them.
_written: list[tuple[int, str]] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def whole_numbers(df: DataFrame, id_col: str) -> Column:
    """The id column as a long. Operators that order documents, or compute with ids, need whole numbers."""
    kind = df.schema[id_col].dataType
    if not isinstance(kind, (ByteType, ShortType, IntegerType, LongType)):
        raise ValueError(f"{id_col} must hold whole numbers, not {kind.simpleString()}")
    return F.col(f"`{id_col}`").cast("long")


def scratch_root(spark: SparkSession) -> str:
    """The shared folder of the cluster. A temporary folder only where none is named and all runs in one process (local tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
    if not _own_scratch:
        _own_scratch.append(tempfile.mkdtemp(prefix="tilejoin-scratch-"))
        atexit.register(shutil.rmtree, _own_scratch[0], True)
    return _own_scratch[0]


def scratch_path(spark: SparkSession, name: str) -> str:
    path = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
    _written.append((threading.get_ident(), path))
    return path


def scratch_mark() -> int:
    return len(_written)


def clear_scratch(spark: SparkSession, since: int, keep: int = 0) -> None:
    """Deletes the scratch tables that this thread has written since a mark, but the last `keep`. Nothing that is still to run may read them."""
    own = [x for x in _written[since:] if x[0] == threading.get_ident()]
    jvm = spark.sparkContext._jvm
    for entry in own[: len(own) - keep]:
        path = jvm.org.apache.hadoop.fs.Path(entry[1])
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
        _written.remove(entry)


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Writes df to the shared folder and reads it back: later stages survive lost executors without its lineage."""
    path = scratch_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once, however often body names it.

    The optimizer may merge projections and copy an expression to each of its uses, which within a lambda function
    means once an element; a lambda's own variable is not copied.
    """
    return F.get(F.transform(F.array(value), body), F.lit(0))


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def words_of(text: str) -> list[str]:
    """The WORD matches of a text; str.split() where it gives the same, as it is several times faster."""
    return WORD.findall(text) if ODD_SPACE.search(text) else text.split()


def rows_of(batch: pa.RecordBatch, *names: str) -> Iterator[tuple]:
    """Rows of some columns of an Arrow batch as Python values."""
    return zip(*(batch.column(n).to_pylist() for n in names), strict=True)


def slices(batches: Iterator[pa.RecordBatch], text: str, limit: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts Arrow batches so that a slice holds about limit bytes of text, or one longer row."""
    for batch in batches:
        if batch.num_rows == 0:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(text)), 0).to_pylist()
        start = held = 0
        for i, n in enumerate(sizes):
            if i > start and held + n > limit:
                yield batch.slice(start, i - start)
                start, held = i, 0
            held += n
        yield batch.slice(start)
