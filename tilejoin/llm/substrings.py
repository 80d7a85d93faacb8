"""Exact repeated substrings across documents, by suffix arrays over the places where documents can share them.

1. Every window of `length` bytes is put under the smallest hash of the GRAM-byte strings inside it, so equal windows are
   put under equal hashes. Neighbouring windows under one hash form a segment.
2. Hashes under which one segment alone stands hold no repeat, unless it repeats in itself. A bitmap of fixed size, built by a distributed aggregation
   from the hashes that occur twice or more, keeps nearly all of them out of the shuffles; a false hit costs a row.
3. Segments with equal bytes (128 hash bits) are one group: all but the first are repeats as a whole, and only the first goes on.
4. Under each hash, the different segments (or one that repeats in itself) are sorted in an enhanced suffix array. A stack scan over its common prefixes
   gives the interval tree; intervals of `length` or more whose occurrences differ on their left are the maximal repeats, each with all its
   occurrences. Every repeated window lies in the maximal repeat that has the same occurrences, so the windows of all occurrences but each
   repeat's earliest are those to remove. The scan tells each occurrence once, with the longest repeat in which it is not the earliest.
   Hashes with more than `bucket` different segments are spread by window instead of gathered: a window's 128-bit hash is grouped.

Texts are read again for each step and never shuffled before the last, which brings the repeats to their documents.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import suffix
from .common import materialize, partitions, slices, whole_numbers

#: Odd multipliers and shifts of a 64-bit finalizer; fixed values.
MIX1, MIX2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)
#: Bits of the bitmaps, of which one step broadcasts one: 2**27 bits are 16 MB whatever the size of the table.
BITMAP_BITS = 27
#: Bytes of text that are hashed at once.
STRETCH = 1 << 18
#: Stretches whose rows are sorted together before they leave a task: about 8 MB of text.
TOGETHER = 32


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(33))
    x = x * MIX1
    x ^= x >> np.uint64(29)
    x *= MIX2
    x ^= x >> np.uint64(32)
    return x


@dataclass
class Segments:
    """Runs of windows under one hash in a stretch of texts: offsets of the first windows, windows in each, two hashes.

    again: whether a window may occur twice in the segment itself, as in text of a short period.
    """

    start: np.ndarray
    windows: np.ndarray
    under: np.ndarray
    body: np.ndarray
    again: np.ndarray


def _window_hashes(words: np.ndarray, widths: tuple[int, ...], salt: int = 0) -> list[np.ndarray]:
    """For each width, in ascending order: hashes of the width-byte strings from each byte. words: the 8 bytes from each byte.

    Hashes of 8, 16, 32, ... bytes are made of two of the half width, any other width of two that overlap.
    """
    out, held, size = [], words, 8
    factors = (np.uint64(0x9E3779B97F4A7C15 + 2 * salt), np.uint64(0xD6E8FEB86659FD93 + 2 * salt))

    def joined(apart: int) -> np.ndarray:
        n = len(held) - apart
        total = held[:n] * factors[0]
        total ^= total >> np.uint64(32)
        total += held[apart : apart + n]
        total *= factors[1]
        total ^= total >> np.uint64(29)
        return total

    for width in widths:
        while 2 * size <= width:
            held, size = joined(size), 2 * size
        out.append(_mix(joined(width - size)))
    return out


def segments(data: np.ndarray, first: np.ndarray, length: int, gram: int) -> Segments:
    """data: texts one after the other; first: where each begins, and the end. Windows over two texts are left out."""
    none = Segments(*(np.empty(0, t) for t in (np.int64, np.int64, np.uint64, np.uint64, bool)))
    n = len(data) - length + 1
    if n < 1:
        return none
    words = np.ndarray((len(data) - 7,), "<u8", np.ascontiguousarray(data), strides=(1,)).astype(np.uint64)
    places, own = _window_hashes(words, (gram, length))
    low = places
    span, reach = length - gram + 1, 1
    while 2 * reach <= span:
        low = np.minimum(low[: len(low) - reach], low[reach:])
        reach *= 2
    low = np.minimum(low[:n], low[span - reach : span - reach + n])
    inside = np.zeros(n, bool)
    sizes = np.diff(first)
    for a, size in zip(first[:-1].tolist(), sizes.tolist(), strict=True):
        inside[a : max(a, a + size - length + 1)] = True
    opens = inside.copy()
    opens[1:] &= (low[1:] != low[:-1]) | ~inside[:-1]
    starts = np.flatnonzero(opens)
    if not len(starts):
        return none
    closes = inside.copy()
    closes[:-1] &= (low[1:] != low[:-1]) | ~inside[1:]
    windows = np.flatnonzero(closes) - starts + 1
    longest = 4 * length
    if (windows > longest).any():  # text of one short period: cut the run
        parts = -(-windows // longest)
        begin = np.repeat(starts, parts)
        step = (np.arange(len(begin)) - np.repeat(np.cumsum(parts) - parts, parts)) * longest
        windows = np.minimum(longest, np.repeat(windows, parts) - step)
        starts = begin + step
    # The windows' own hashes, weighted by place in the segment and summed: a hash of the segment's bytes.
    place = np.uint64(2) * np.arange(n, dtype=np.uint64) + np.uint64(1)
    sums, weighted = (np.r_[np.uint64(0), np.cumsum(x)] for x in (own, own * place))
    ends = starts + windows
    body = (weighted[ends] - weighted[starts]) - (sums[ends] - sums[starts]) * (np.uint64(2) * starts.astype(np.uint64))
    # A place is chosen if it is the smallest of some window. Windows can only repeat in one segment if its hash is chosen
    # twice within the span, and no other place is chosen between the two.
    high = np.r_[np.zeros(span - 1, np.uint64), low, np.zeros(span - 1, np.uint64)]
    reach = 1
    while 2 * reach <= span:
        high = np.maximum(high[: len(high) - reach], high[reach:])
        reach *= 2
    high = np.maximum(high[: n + span - 1], high[span - reach : span - reach + n + span - 1])
    chosen = np.flatnonzero(high == places[: n + span - 1])
    again = (np.diff(chosen) < span) & (places[chosen[1:]] == places[chosen[:-1]])
    again = np.isin(low[starts], places[chosen[1:][again]])
    # Smallest hashes crowd at the low end; mixed once more they spread evenly again, as bitmaps and partitions want them.
    return Segments(starts, windows, _mix(low[starts] + MIX2), _mix(body ^ windows.astype(np.uint64)), again)


class Bitmap:
    """A set of 64-bit hashes that may hold more than was put in. Of a hash, its upper 32 bits count."""

    def __init__(self, words: np.ndarray):
        self.words = words

    @classmethod
    def of(cls, upper: DataFrame, column: str) -> "Bitmap":
        """Of a column with the upper 32 bits as an int. The driver gets 2**BITMAP_BITS bits, whatever the number of rows."""
        at = f"shiftrightunsigned({column}, {32 - BITMAP_BITS})"
        table = upper.groupBy(F.expr(f"shiftrightunsigned({at}, 6)").alias("w")).agg(F.expr(f"bit_or(shiftleft(1L, {at} & 63))").alias("b")).toArrow()
        words = np.zeros(1 << (BITMAP_BITS - 6), np.uint64)
        words[table.column("w").to_numpy()] = table.column("b").to_numpy().view(np.uint64)
        return cls(words)

    def holds(self, hashes: np.ndarray) -> np.ndarray:
        at = hashes >> np.uint64(64 - BITMAP_BITS)
        return (self.words[(at >> np.uint64(6)).astype(np.int64)] >> (at & np.uint64(63))) & np.uint64(1) == 1


def _upper(hashes: np.ndarray) -> pa.Array:
    """The upper 32 bits of hashes."""
    return pa.array((hashes >> np.uint64(32)).astype(np.uint32).view(np.int32))


def _place_hash(doc: np.ndarray, start: np.ndarray) -> np.ndarray:
    return _mix(_mix(doc.astype(np.int64).view(np.uint64)) + start.astype(np.uint64) * MIX1)


def _stretches(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(document ids, bytes, where each text begins and the end) of slices of a batch, small enough for a processor's cache."""
    for part in slices(iter([batch]), "text", STRETCH):
        texts = part.column("text").cast(pa.large_binary())
        sizes = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False)
        data = np.frombuffer(b"".join(x or b"" for x in texts.to_pylist()), np.uint8)
        yield part.column("doc_id").to_numpy(zero_copy_only=False).astype(np.int64), data, np.r_[0, np.cumsum(sizes)].astype(np.int64)


def _later(under: np.ndarray, body: np.ndarray, doc: np.ndarray, start: np.ndarray, heads: bool = False):
    """Of rows in order: which stand at another place than the first of their (under, body); with heads, also each one's first."""
    new = np.r_[True, (under[1:] != under[:-1]) | (body[1:] != body[:-1])] if len(under) else np.empty(0, bool)
    head = np.maximum.accumulate(np.where(new, np.arange(len(under)), 0))
    later = (doc != doc[head]) | (start != start[head])
    return (later, head) if heads else later


def _tie(joined: np.ndarray, sizes: np.ndarray, length: int) -> tuple[suffix.TiedSuffixes, np.ndarray, np.ndarray]:
    """Suffixes of byte strings that share `length` bytes; for each byte its string, and where each string begins."""
    begin = np.cumsum(sizes) - sizes
    owner = np.repeat(np.arange(len(sizes)), sizes)
    end = np.repeat(begin + sizes, sizes)
    padded = np.r_[joined, np.zeros(8, np.uint8)]
    key = np.ndarray((len(joined),), ">u8", padded, strides=(1,)).astype(np.uint64)
    # The first 7 bytes in their order, zero bytes beyond a text's end, and then whether the text has them all.
    left = np.minimum(end - np.arange(len(joined)), 7).astype(np.uint64)
    cut = (np.uint64(8) - left) * np.uint64(8)
    key = (((key >> cut) << cut) | ((left == 7).astype(np.uint64) << np.uint64(7))) ^ np.uint64(1 << 63)
    return suffix.tied_suffixes(joined, key.view(np.int64), end, length, 7, left < 7), owner, begin


def _compare(docs: DataFrame, length: int, gram: int, bucket: int, id_col: str, text: str, runs: bool) -> DataFrame:
    """Runs of later windows, or the occurrences of the maximal repeats among different segments."""
    if not 8 <= gram <= length:
        raise ValueError("gram must be from 8 to length")
    spark = docs.sparkSession
    source = docs.select(whole_numbers(docs, id_col).alias("doc_id"), F.col(f"`{text}`").alias("text")).where("doc_id is not null")

    def hashes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def out() -> pa.RecordBatch:
            upper, n = np.unique(np.concatenate([np.empty(0, np.uint32), *held]), return_counts=True)
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(upper.view(np.int32)), pa.array(np.minimum(n, 2), pa.int8())], ["upper", "n"])

        for batch in batches:
            for _, data, first in _stretches(batch):
                found = segments(data, first, length, gram)
                held += [(x >> np.uint64(32)).astype(np.uint32) for x in (found.under, found.under[found.again])]
                if len(held) >= 2 * TOGETHER:
                    yield out()
        yield out()

    shared = source.mapInArrow(hashes, "upper int, n byte").groupBy("upper").agg(F.sum("n").alias("n")).where("n > 1")
    often = spark.sparkContext.broadcast(Bitmap.of(shared, "upper"))

    def listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []

        def out() -> pa.RecordBatch:
            under, body, doc, info = (np.concatenate(x) for x in zip(*held, strict=True))
            held.clear()
            # What is not the first of its bytes among these is a copy already and needs no company: a group of copies that
            # fills a table travels as one row for each time this is called.
            order = np.lexsort((info, doc, body, under))
            under, body, doc, info = under[order], body[order], doc[order], info[order]
            copy = _later(under, body, doc, info >> 20)
            under, body = np.where(copy, _mix(doc.view(np.uint64)), under), np.where(copy, np.uint64(0), body)
            return pa.RecordBatch.from_arrays([pa.array(x) for x in (under.view(np.int64), body.view(np.int64), doc, info | copy)], ["under", "body", "doc_id", "info"])

        for batch in batches:
            for doc, data, first in _stretches(batch):
                own = segments(data, first, length, gram)
                some = often.value.holds(own.under)
                start = own.start[some]
                owner = np.searchsorted(first, start, side="right") - 1
                held.append((own.under[some], own.body[some], doc[owner], (start - first[owner]) << 20 | own.windows[some] << 2 | own.again[some].astype(np.int64) << 1))
                if len(held) >= TOGETHER:
                    yield out()
        if held:
            yield out()

    def judged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None  # the last group's first row
        for batch in batches:
            if not batch.num_rows:
                continue
            under, body, doc, info = (batch.column(c).to_numpy() for c in ("under", "body", "doc_id", "info"))
            start, windows, again, copy = info >> 20, info >> 2 & 0x3FFFF, info & 2 > 0, info & 1 > 0
            keys = under, body, doc, start
            if held is not None:
                keys = tuple(np.r_[h, x] for h, x in zip(held, keys, strict=True))
            later, head = _later(*keys, True)
            held = tuple(x[head[-1]] for x in keys)
            follows = np.r_[False, (keys[0][1:] == keys[0][:-1]) & (keys[1][1:] == keys[1][:-1])]
            skip = len(later) - batch.num_rows
            copy = copy | later[skip:]
            # A row of a place that is named already (rows of one id) is neither.
            for kind in (copy, ~copy & ~follows[skip:]):
                chosen = [x[kind] for x in (under, doc, start, windows, again)]
                yield pa.RecordBatch.from_arrays([*map(pa.array, chosen), pa.array(copy[kind])], ["under", "doc_id", "start", "windows", "again", "copy"])

    rows = source.mapInArrow(listed, "under long, body long, doc_id long, info long")
    dealt = rows.repartition(partitions(spark), "under", "body").sortWithinPartitions("under", "body", "doc_id", "info")
    told = materialize(dealt.mapInArrow(judged, "under long, doc_id long, start long, windows long, again boolean, copy boolean"), "segments")
    whole = told.where("copy").select("doc_id", "start", "windows")
    heads = told.where("not copy")
    # Hashes with several bodies, or one that repeats in itself: again by a bitmap, so that only their heads are shuffled.
    weights = heads.select(F.shiftright("under", 32).cast("int").alias("upper"), F.when(F.col("again"), 2).otherwise(1).cast("byte").alias("n"))
    mixed = spark.sparkContext.broadcast(Bitmap.of(weights.groupBy("upper").agg(F.sum("n").alias("n")).where("n > 1"), "upper"))

    def several(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(mixed.value.holds(batch.column("under").to_numpy().view(np.uint64))))

    some = materialize(heads.select("under", "doc_id", "start", "again").mapInArrow(several, "under long, doc_id long, start long, again boolean"), "heads")
    met = some.groupBy("under").agg(F.count("*").alias("m"), F.bool_or("again").alias("any")).where("m > 1 or any").select("under", "m")
    different = materialize(some.join(met, "under").select("under", "m", "doc_id", "start"), "different")

    def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = _place_hash(batch.column("doc_id").to_numpy(), batch.column("start").to_numpy())
            yield pa.RecordBatch.from_arrays([_upper(at)], ["upper"])

    wanted = spark.sparkContext.broadcast(Bitmap.of(different.select("doc_id", "start").mapInArrow(placed, "upper int"), "upper"))

    def bodies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for doc, data, first in _stretches(batch):
                found = segments(data, first, length, gram)
                some = often.value.holds(found.under)
                start, windows, under = found.start[some], found.windows[some], found.under[some]
                owner = np.searchsorted(first, start, side="right") - 1
                inside = start - first[owner]
                some = wanted.value.holds(_place_hash(doc[owner], inside))
                raw = data.tobytes()
                parts = [raw[a : a + w + length - 1] for a, w in zip(start[some].tolist(), windows[some].tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(under[some].view(np.int64)), pa.array(doc[owner][some]), pa.array(inside[some]), pa.array(parts, pa.binary())], ["under", "doc_id", "start", "bytes"])

    texts = source.mapInArrow(bodies, "under long, doc_id long, start long, bytes binary").join(different, ["under", "doc_id", "start"])
    dense = not different.where(F.col("m") > bucket).isEmpty()
    if dense:  # they are read twice then
        texts = materialize(texts, "ends")

    def runs_of(found: suffix.TiedSuffixes, left: np.ndarray, doc: np.ndarray, start: np.ndarray, owner: np.ndarray, begin: np.ndarray) -> Iterator[pa.RecordBatch]:
        """What is later, as runs of windows that touch no more."""
        place = np.empty(len(doc), np.int64)
        place[np.argsort(doc, kind="stable")] = np.cumsum(np.r_[False, np.diff(np.sort(doc)) != 0])
        rank = np.zeros(len(left), np.int64)
        own = owner[found.start]
        # Documents in order, places inside them below 2**40.
        rank[found.start] = place[own] << 40 | (start[own] + found.start - begin[own])
        at, size = suffix.later_occurrences(found, left, rank)
        if not len(at):
            return
        own = owner[at]
        d, s, w = doc[own], start[own] + at - begin[own], size - length + 1
        order = np.lexsort((s, d))
        d, s, w = d[order], s[order], w[order]
        # Runs of one document that meet are one: places of documents far apart, so that one running maximum serves them all.
        key = np.cumsum(np.r_[0, np.diff(d) != 0]) << 40
        stop = np.maximum.accumulate(key + s + w)
        opens = np.flatnonzero(np.r_[True, (key + s)[1:] > stop[:-1]])
        last = np.r_[opens[1:], len(d)] - 1
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in (d[opens], s[opens], stop[last] - (key + s)[opens])], ["doc_id", "start", "windows"])

    def groups_of(found: suffix.TiedSuffixes, left: np.ndarray, doc: np.ndarray, start: np.ndarray, owner: np.ndarray, begin: np.ndarray) -> Iterator[pa.RecordBatch]:
        """Every occurrence of every maximal repeat, some 100,000 rows at a time or one repeat."""
        size, a, b = suffix.repeat_intervals(found, left)
        ends = np.cumsum(b - a)
        k = 0
        while k < len(a):
            stop = max(k + 1, int(np.searchsorted(ends, (ends[k - 1] if k else 0) + 100_000)))
            counts = (b - a)[k:stop]
            group = np.repeat(np.arange(k, stop), counts)
            at = found.start[np.arange(len(group)) - np.repeat(np.cumsum(counts) - counts, counts) + np.repeat(a[k:stop], counts)]
            own = owner[at]
            d, s = doc[own], start[own] + at - begin[own]
            order = np.lexsort((s, d, group))
            d, s, group = d[order], s[order], group[order]
            head = np.maximum.accumulate(np.where(np.r_[False, group[1:] == group[:-1]], 0, np.arange(len(d))))
            name = _mix(_place_hash(d[head], s[head]) + size[group].astype(np.uint64)).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (name, size[group], d, s)], ["repeat", "length", "doc_id", "start"])
            k = stop

    def compared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("parts")
            lengths = np.diff(lists.offsets.to_numpy())
            parts = lists.flatten()
            held, sizes = parts.field("bytes"), np.cumsum(lengths)
            bounds = np.frombuffer(held.buffers()[1], np.int32)[held.offset : held.offset + len(held) + 1] if len(held) else np.zeros(1, np.int32)
            data = np.frombuffer(held.buffers()[2], np.uint8) if len(held) else np.empty(0, np.uint8)
            doc, start = parts.field("doc_id").to_numpy(), parts.field("start").to_numpy()
            at = 0
            while at < len(sizes):  # whole groups, about a MB at a time
                low = int(sizes[at - 1]) if at else 0
                stop = max(at + 1, int(np.searchsorted(bounds[sizes], bounds[low] + (1 << 20))))
                high = int(sizes[stop - 1])
                found, owner, begin = _tie(data[bounds[low] : bounds[high]], np.diff(bounds[low : high + 1]).astype(np.int64), length)
                if len(found.start):
                    body = data[bounds[low] : bounds[high]].astype(np.int64)
                    left = np.r_[-1, body[:-1]]
                    left[begin] = -1 - begin
                    yield from (runs_of if runs else groups_of)(found, left, doc[low:high], start[low:high], owner, begin)
                at = stop

    grouped = texts.where(F.col("m") <= bucket).groupBy("under").agg(F.collect_list(F.struct("doc_id", "start", "bytes")).alias("parts")).select("parts")
    told_of = grouped.mapInArrow(compared, "doc_id long, start long, windows long" if runs else "repeat long, length long, doc_id long, start long")
    if not runs:
        return told_of

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, batch.num_rows, 4096):
                part = batch.slice(k, 4096)
                raw = part.column("bytes").to_pylist()
                sizes = np.array([len(x) for x in raw], np.int64)
                data = np.frombuffer(b"".join(raw), np.uint8)
                words = np.ndarray((len(data) - 7,), "<u8", data, strides=(1,)).astype(np.uint64)
                counts = sizes - length + 1
                owner = np.repeat(np.arange(len(raw)), counts)
                inside = np.arange(len(owner)) - np.repeat(np.cumsum(counts) - counts, counts)
                at = np.repeat(np.cumsum(sizes) - sizes, counts) + inside
                one, two = (_window_hashes(words, (length,), salt)[0][at] for salt in (1, 2))
                doc, start = (part.column(c).to_numpy()[owner] for c in ("doc_id", "start"))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (one.view(np.int64), two.view(np.int64), doc, start + inside)], ["one", "two", "doc_id", "start"])

    found = whole.union(told_of)
    if not dense:
        return found
    each = materialize(texts.where(F.col("m") > bucket).mapInArrow(spread, "one long, two long, doc_id long, start long"), "windows")
    firsts = each.groupBy("one", "two").agg(F.min(F.struct("doc_id", "start")).alias("first"), F.count("*").alias("n")).where("n > 1")
    hot = each.join(firsts, ["one", "two"]).where(F.struct("doc_id", "start") != F.col("first"))
    return found.union(hot.select("doc_id", "start", F.lit(1).cast("long").alias("windows")))


def repeat_groups(docs: DataFrame, length: int = 100, gram: int = 40, bucket: int = 4096, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(repeat, length, doc_id, start): every occurrence of each maximal repeat of `length` bytes or more, one row each; `repeat` names the group.

    A repeat that runs over several segments is told in each of them. Segments that are copies of another one as a whole, and hashes with
    over `bucket` segments, are not taken apart; remove_repeats() has their spans. Rows with a null id are left out.
    """
    return _compare(docs, length, gram, bucket, id_col, text, runs=False)


def repeated_windows(docs: DataFrame, length: int = 100, gram: int = 40, bucket: int = 4096, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, start, windows): runs of window starts whose `length` bytes also start earlier (smaller id, or earlier in the same text).

    A window may be named by several runs. Rows of one id count as one place: equal windows at equal places in them are no repeats.
    Ids are whole numbers (ValueError otherwise). Rows with a null id are left out here.
    """
    return _compare(docs, length, gram, bucket, id_col, text, runs=True)


def remove_repeats(docs: DataFrame, length: int = 100, gram: int = 40, bucket: int = 4096, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_bytes, spans, kept): spans are the maximal removed runs of bytes as structs (start, stop), kept the bytes left.

    Null texts count as empty. Spans may cut UTF-8 characters, so kept is binary. Rows of one id are cut alike, each within
    its own length; rows with a null id are kept whole. One row for each row of docs.
    """
    runs = repeated_windows(docs, length, gram, bucket, id_col, text)
    # A run is one long: its start and its windows.
    spans = runs.groupBy("doc_id").agg(F.collect_list(F.shiftleft("start", 32).bitwiseOR(F.col("windows"))).alias("runs"))
    source = docs.select(whole_numbers(docs, id_col).alias("doc_id"), F.col(f"`{text}`").alias("text"))

    def merged(runs: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        runs = np.sort(runs)
        start, stop = np.minimum(runs >> 32, size), np.minimum((runs >> 32) + (runs & 0xFFFFFFFF) + length - 1, size)
        stop = np.maximum.accumulate(stop)
        opens = np.r_[True, start[1:] > stop[:-1]]
        last = np.r_[opens[1:], True]
        kept = start[opens] < stop[last]
        return start[opens][kept], stop[last][kept]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))
        for batch in slices(batches, "text"):
            sizes, counts, starts, stops, left = [], [], [], [], []
            for text, runs in zip(batch.column("text").cast(pa.large_binary()).to_pylist(), batch.column("runs"), strict=True):
                text = text or b""
                sizes.append(len(text))
                if not runs.is_valid or not len(runs.values):
                    counts.append(0)
                    left.append(text)
                    continue
                a, b = merged(runs.values.to_numpy(), len(text))
                counts.append(len(a))
                starts.append(a)
                stops.append(b)
                left.append(b"".join(text[x:y] for x, y in zip([0, *b.tolist()], [*a.tolist(), len(text)], strict=True)))
            inner = pa.StructArray.from_arrays([pa.array(np.concatenate([np.empty(0, np.int64), *x])) for x in (starts, stops)], ["start", "stop"])
            spans = pa.ListArray.from_arrays(pa.array(np.cumsum([0, *counts]), pa.int32()), inner)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sizes, pa.int64()), spans.cast(kind), pa.array(left, pa.binary())], ["doc_id", "n_bytes", "spans", "kept"])

    return source.join(spans, "doc_id", "left").mapInArrow(cut, "doc_id long, n_bytes long, spans array<struct<start:long,stop:long>>, kept binary")
