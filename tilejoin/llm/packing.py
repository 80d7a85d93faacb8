"""Bounded-space best-fit packing of token pieces into sequences of one length.

Texts are cut into pieces in the tasks that read them, so only a few integers a piece are shuffled. Pieces are dealt by
hash into groups of about `group_pieces`, whatever the size of the table; each group is packed online, in the order of the pieces'
hashes and without looking ahead, with a fixed number of open bins that is far below the group's.
"""

from __future__ import annotations

import math
import zlib
from collections import defaultdict
from collections.abc import Iterable, Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, slices
from .tokens import WordTokenizer

PIECES = "piece int, start long, length long, ids_crc32 long"


class OpenBins:
    """At most `most` open bins, found by free space in a bitset: bit f is set if a bin with f free tokens is open."""

    def __init__(self, capacity: int, most: int):
        self.capacity, self.most, self.open, self.free, self.next = capacity, most, 0, 0, 0
        self.by_free: dict[int, list[int]] = defaultdict(list)

    def _take(self, free: int) -> int:
        bins = self.by_free[free]
        taken = bins.pop()
        if not bins:
            self.free &= ~(1 << free)
        self.open -= 1
        return taken

    def put(self, length: int) -> tuple[int, int]:
        """(bin, offset) of a piece: the fullest bin that holds it, or a new one, for which the fullest may have to close."""
        fits = self.free >> length
        if fits:
            free = length + (fits & -fits).bit_length() - 1
            number = self._take(free)
        else:
            number, free = self.next, self.capacity
            self.next += 1
        left = free - length
        if left:
            if self.open == self.most:
                self._take((self.free & -self.free).bit_length() - 1)
            self.by_free[left].append(number)
            self.free |= 1 << left
            self.open += 1
        return number, self.capacity - free


def pack(lengths: Iterable[int], capacity: int, open_bins: int) -> list[tuple[int, int]]:
    bins = OpenBins(capacity, open_bins)
    return [bins.put(n) for n in lengths]


def cut(docs: DataFrame, tokenizer: str, end_id: int, capacity: int, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32) of each piece: a text's ids and end_id, cut every `capacity` ids."""
    end = end_id.to_bytes(4, "little")
    source = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text}`").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = WordTokenizer.of(tokenizer).encode
        for batch in slices(batches, "text"):
            rows = []
            for doc_id, value in zip(batch.column("doc_id").to_pylist(), batch.column("text").cast(pa.binary()).to_pylist(), strict=True):
                ids = encode(value) + end
                rows += [(doc_id, k, at // 4, len(part) // 4, zlib.crc32(part)) for k, at in enumerate(range(0, len(ids), 4 * capacity)) if (part := ids[at : at + 4 * capacity])]
            columns = zip(*rows, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (batch.schema.field("doc_id").type, pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return source.mapInArrow(run, f"doc_id {source.schema['doc_id'].dataType.simpleString()}, {PIECES}")


def pack_documents(docs: DataFrame, tokenizer: str, end_id: int = 1, capacity: int = 4096, open_bins: int = 256, group_pieces: int = 1 << 18, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """cut()'s pieces with sequence_id and offset.

    Null and empty texts are one piece of the end id. Repeated rows are packed each for itself. An empty table gives no
    rows. A task packs one group as it reads it and remembers open_bins bins; a piece that fits none opens one, for which the fullest
    closes. What a group leaves open at its end is a few dozen bins that are not full: half a percent of a group at most.
    """
    pieces = materialize(cut(docs, tokenizer, end_id, capacity, id_col, text), "pieces")
    groups = max(1, math.ceil(pieces.count() / group_pieces))
    drawn = F.xxhash64("doc_id", "piece")
    keyed = pieces.withColumns({"_group": F.pmod(drawn, F.lit(groups)).cast("int"), "_order": drawn})
    dealt = keyed.repartitionById(groups, "_group").sortWithinPartitions("_group", "_order", "doc_id", "piece", "length", "ids_crc32").drop("_order")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        bins: OpenBins | None = None
        for frame in frames:
            bins = bins or OpenBins(capacity, open_bins)
            placed = [bins.put(n) for n in frame["length"].tolist()]
            own = frame.pop("_group").to_numpy("int64") << 32
            yield frame.assign(sequence_id=own + [b for b, _ in placed], offset=[o for _, o in placed])

    return dealt.mapInPandas(run, f"{', '.join(f'{f.name} {f.dataType.simpleString()}' for f in pieces.schema)}, sequence_id long, offset long")
