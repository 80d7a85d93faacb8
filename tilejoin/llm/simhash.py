"""SimHash near-duplicates: fingerprints, pigeonhole blocks, verified Hamming distances, components.

Sixty-four bits are cut into BLOCKS blocks. Two fingerprints that differ in at most `distance` bits agree on at least
BLOCKS - distance blocks, so they meet under one of the keys made of that many blocks. Equal fingerprints are one row
before any key is made. A key with more than `bucket` fingerprints is cut again over the bits it leaves open, as
often as needed: with at most 8 open bits a key can hold 256 fingerprints, so every compared group is bounded and none is dropped.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, materialize, partitions, slices, words_of
from .components import connected_components
from .substrings import Bitmap

BLOCKS = 6
SEED = 42
_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def fingerprint(text: str | None, width: int) -> int:
    """Bits set in over half of the XXH64 values of the text's width-word shingles; zero without words."""
    from xxhash import xxh64_intdigest

    words = [w.encode() for w in WORD.findall((text or "").translate(_LOWER))]
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    if len(words) <= width:
        hashes = [xxh64_intdigest(joined, SEED)]
    else:
        starts = [0, *(ends[: len(words) - width] + 1).tolist()]
        hashes = [xxh64_intdigest(joined[a:b], SEED) for a, b in zip(starts, ends[width - 1 :].tolist(), strict=True)]
    ones, n = np.zeros(64, np.int64), len(hashes)
    for at in range(0, n, 1 << 16):
        part = np.array(hashes[at : at + (1 << 16)], "<u8")
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, width: int, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, fp): fp holds the 64 bits as a signed long. Null texts count as empty."""
    source = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text}`").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            made = np.array([fingerprint(t, width) for t in batch.column("text").to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(made)], ["doc_id", "fp"])

    return source.mapInArrow(run, f"doc_id {source.schema['doc_id'].dataType.simpleString()}, fp long")


@lru_cache(maxsize=4096)
def _finer(mask: int, distance: int) -> tuple[int, ...]:
    """The masks of the next keys: `mask` and, of the blocks over the bits it leaves open, each BLOCKS - distance."""
    left = [b for b in range(64) if not mask >> b & 1]
    blocks = [sum(1 << int(b) for b in part) for part in np.array_split(left, BLOCKS)]
    return tuple(mask | sum(chosen) for chosen in combinations(blocks, BLOCKS - distance))


def _keys(rows: DataFrame, distance: int) -> DataFrame:
    """(mask, part, fp): part is fp under mask, one level finer than the mask in rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            masks, fps = (np.asarray(batch.column(c)).astype(np.int64).view(np.uint64) for c in ("mask", "fp"))
            for mask in np.unique(masks):
                own = fps[masks == mask]
                for finer in _finer(int(mask), distance):
                    bits = np.uint64(finer)
                    columns = np.full(len(own), bits), own & bits, own
                    yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c).view(np.int64)) for c in columns], ["mask", "part", "fp"])

    return rows.select("mask", "fp").mapInArrow(run, "mask long, part long, fp long")


def _forest(fps: np.ndarray, distance: int) -> list[tuple[int, int]]:
    """Links that join what pairs within the distance join: no more than one a fingerprint."""
    near = np.argwhere(np.triu(np.bitwise_count((fps[:, None] ^ fps[None, :]).view(np.uint64)) <= distance, 1))
    if len(near) < len(fps):
        return [(int(fps[i]), int(fps[j])) for i, j in near]
    root = list(range(len(fps)))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = i = root[root[i]]
        return i

    out = []
    for i, j in near.tolist():
        a, b = find(i), find(j)
        if a != b:
            root[b] = a
            out.append((int(fps[i]), int(fps[j])))
    return out


def links(fps: DataFrame, distance: int = 3, bucket: int = 1024) -> DataFrame:
    """(a, b): verified pairs of the distinct values of column fp, whose components are those of all pairs within the distance."""
    if not 0 <= distance < BLOCKS:
        raise ValueError(f"distance must be from 0 to {BLOCKS - 1}")
    spark, found = fps.sparkSession, []
    rows = fps.where("fp is not null").select(F.lit(0).cast("long").alias("mask"), "fp").distinct()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pairs = [p for group in batch.column("fps") for p in _forest(np.asarray(group.values, np.int64), distance)]
            if pairs:
                a, b = zip(*pairs, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    while True:
        keyed = _keys(rows, distance)
        counts = materialize(keyed.groupBy("mask", "part").agg(F.count("*").alias("n")).where("n > 1"), "blocks")
        small = keyed.join(counts.where(F.col("n") <= bucket), ["mask", "part"], "left_semi")
        groups = small.groupBy("mask", "part").agg(F.collect_list("fp").alias("fps")).select("fps")
        found.append(materialize(groups.mapInArrow(run, "a long, b long").distinct(), "near"))
        if counts.where(F.col("n") > bucket).isEmpty():
            break
        rows = materialize(keyed.join(counts.where(F.col("n") > bucket), ["mask", "part"], "left_semi").select("mask", "fp").distinct(), "dense")
    out = found[0]
    for more in found[1:]:
        out = out.union(more)
    return out.repartition(partitions(spark), "a").distinct()


def near_duplicates(docs: DataFrame, width: int = 3, distance: int = 3, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, fp, component_id): component_id is the smallest doc_id that links reach, itself included.

    Texts without words have fingerprint zero and link like any other. Repeated rows get one row each. Rows with a null
    id get their component; a null id is never a component's id unless all its ids are null.
    """
    marked = materialize(fingerprints(docs, width, id_col, text), "fingerprints")
    distinct = materialize(marked.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct")
    joined = connected_components(links(distinct, distance), "a", "b")
    joined = materialize(joined, "classes")
    least = distinct.join(joined, distinct.fp == joined.node).groupBy("component").agg(F.min("first").alias("least"))
    classes = joined.join(least, "component").select(F.col("node").alias("fp"), "least")
    # A table of its own: both sides of the last join are then plain exchanges, of which Spark splits a hot fingerprint's.
    own = materialize(distinct.join(classes, "fp", "left").select("fp", F.coalesce("least", "first").alias("component_id")), "members")
    return marked.join(own, "fp").select("doc_id", "fp", "component_id")


def hexadecimal(fp: str) -> F.Column:
    """A fingerprint as 16 lower-case hexadecimal digits."""
    return F.lower(F.lpad(F.hex(F.col(fp)), 16, "0"))


#: Bits of the wide fingerprint that sorts out pairs, and parts of a shingle set that give keys.
WIDE, PARTS = 512, 32
#: Documents of a key, and shingles of a group of candidates, that one task compares at a time; and links that one task joins.
TOGETHER, SHINGLES, FEW = 8192, 1 << 22, 1 << 18


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _majority(hashes: np.ndarray, starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The SimHash of each run of hashes: runs begin at starts."""
    bits = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    ones = np.add.reduceat(bits, starts, axis=0, dtype=np.int32)
    return np.packbits(2 * ones > counts[:, None], axis=1, bitorder="little").view(np.uint64).ravel()


def sketch(hashes: np.ndarray) -> tuple[int, bytes, list[int]]:
    """Of a set of shingle hashes, sorted: a hash of the set, its wide SimHash, and the keys of its parts.

    The set is parted by the leading bits of the hashes, two to four to a part, and each part's SimHash is a block of the
    document's. Of two sets of similarity 0.8, about half of the parts are equal, so they share a key among PARTS. Sets of
    up to a quarter more may be parted once finer: both ways are taken where that can be.
    """
    n = len(hashes)
    if not n:
        return 0, b"", []
    whole = int(_mixed(hashes).sum(dtype=np.uint64) ^ np.uint64(n))
    one = np.zeros(1, np.int64), np.array([n])
    wide = np.concatenate([_majority(_mixed(hashes + np.uint64((0x9E3779B97F4A7C15 * (k + 1)) % 2**64)), *one) for k in range(WIDE // 64)])
    keys: list[int] = []
    for level in sorted({max(0, int(np.log2(x * n / 2))) for x in (1.0, 1.25)}):
        own = hashes[: np.searchsorted(hashes, np.uint64(PARTS << (64 - level)))] if level > 5 else hashes
        if not len(own):
            continue
        part = own >> np.uint64(64 - level) if level else np.zeros(len(own), np.uint64)
        starts = np.flatnonzero(np.r_[True, part[1:] != part[:-1]])
        prints = _majority(_mixed(own), starts, np.diff(np.r_[starts, len(own)]))
        keys += _mixed(prints ^ _mixed(part[starts] + np.uint64(level << 40))).view(np.int64).tolist()
    return whole, wide.tobytes(), keys


def _shingle_sets(width: int):
    """A function from texts to the sorted hashes of their sets of width-word shingles (of all words, if they are fewer)."""
    from xxhash import xxh64_intdigest

    known: dict[str, int] = {}

    def of(text: str | None) -> np.ndarray:
        words = words_of((text or "").lower())
        found = list(map(known.get, words))
        if None in found:
            if len(known) > 150_000:
                known.clear()
            known.update((w, xxh64_intdigest(w, SEED)) for w in set(words) if w not in known)
            found = list(map(known.__getitem__, words))
        hashes = np.array(found, np.uint64)
        if not len(hashes):
            return hashes
        span = min(width, len(hashes))
        total = np.zeros(len(hashes) - span + 1, np.uint64)
        for k in range(span):
            total = _mixed(total + hashes[k : k + len(total)])
        return np.unique(total)

    return of


def _sketches(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, whole, n, wide, keys) of documents (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes_of = _shingle_sets(width)
        for batch in slices(batches, "text", 1 << 20):
            wholes, counts, wides, keys = [], [], [], []
            for text in batch.column("text").to_pylist():
                hashes = hashes_of(text)
                whole, wide, own = sketch(hashes)
                wholes.append(whole)
                counts.append(len(hashes))
                wides.append(wide)
                keys.append(own)
            columns = [pa.array(np.array(wholes, np.uint64).view(np.int64)), pa.array(counts, pa.int64()), pa.array(wides, pa.binary()), pa.array(keys, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *columns], ["doc_id", "whole", "n", "wide", "keys"])

    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, whole long, n long, wide binary, keys array<long>")


def _dealt(rows: DataFrame, by: str, blocks: str) -> DataFrame:
    """rows with a unit: the group `by`, or, if it is dealt over several blocks, each two of its blocks together. So any two rows of a group meet."""
    block = F.pmod(F.xxhash64("doc_id", F.lit(7)), F.col(blocks))
    unit = lambda i, j: F.xxhash64(by, F.least(i, j), F.greatest(i, j))
    others = F.filter(F.sequence(F.lit(0).cast("long"), F.col(blocks) - 1), lambda j: j != block)
    units = F.when(F.col(blocks) == 1, F.array(unit(block, block))).otherwise(F.transform(others, lambda j: unit(block, j)))
    return rows.withColumn("unit", F.explode(units)).drop(by, blocks)


def _together(rows: DataFrame) -> DataFrame:
    """rows with each unit in one partition, one after the other, its documents in an order that all units share."""
    order = F.xxhash64("doc_id")
    return rows.repartition(partitions(rows.sparkSession), "unit").sortWithinPartitions("unit", order)


def _whole_units(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Of sorted batches, tables of whole units, and where each unit begins and the last ends."""

    def told(parts: list[pa.RecordBatch]) -> tuple[pa.Table, np.ndarray]:
        table = pa.Table.from_batches(parts).combine_chunks()
        units = table.column("unit").to_numpy()
        return table, np.r_[0, np.flatnonzero(units[1:] != units[:-1]) + 1, len(units)]

    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        units = batch.column("unit").to_numpy()
        last = int(np.searchsorted(units, units[-1]))
        if last:
            yield told([*held, batch.slice(0, last)])
            held = [batch.slice(last)]
        elif held and held[-1].column("unit")[0].as_py() != units[0]:
            yield told(held)
            held = [batch]
        else:
            held.append(batch)
    if held:
        yield told(held)


def _grown(n: int, near: Callable[[int, np.ndarray], np.ndarray]) -> list[tuple[int, int]]:
    """Links among 0 to n - 1 that join what all pairs would; near(i, left) tells which of left are near i. Who has been reached is not compared again."""
    left, links = np.arange(n), []
    while len(left) > 1:
        reached, left = [int(left[0])], left[1:]
        for i in reached:
            if not len(left):
                break
            hit = near(i, left)
            found = left[hit].tolist()
            if found:
                links += [(i, j) for j in found]
                reached += found
                left = left[~hit]
    return links


def _pairs(ids: pa.ChunkedArray, links: list[tuple[int, int]]) -> pa.RecordBatch:
    i, j = np.array(links, np.int64).reshape(-1, 2).T
    return pa.RecordBatch.from_arrays([ids.take(pa.array(x)).combine_chunks() for x in (i, j)], ["a", "b"])


def _near_in_keys(rows: DataFrame, similarity: float) -> DataFrame:
    """(a, b) of (unit, doc_id, n, wide): links that join, in each unit, all pairs whose sizes allow the similarity and whose wide fingerprints are at most as far apart as it makes them, plus three standard deviations."""
    # Cosine of two sets of similarity s and like size: 2 s / (1 + s).
    share = float(np.arccos(2 * similarity / (1 + similarity)) / np.pi)
    most = int(WIDE * share + 3 * (WIDE * share * (1 - share)) ** 0.5)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, ends in _whole_units(batches):
            wide = np.frombuffer(b"".join(table.column("wide").to_pylist()), np.uint64).reshape(-1, WIDE // 64)
            n = table.column("n").to_numpy()

            def near(i, j, wide=wide, n=n):
                fits = np.minimum(n[i], n[j]) >= np.maximum(n[i], n[j]) * similarity
                return fits & (np.bitwise_count(wide[i] ^ wide[j]).sum(axis=1) <= most)

            sizes, links = np.diff(ends), []
            two = ends[:-1][sizes == 2]
            links += [(i, i + 1) for i in two[near(two, two + 1)].tolist()]
            for at, size in zip(ends[:-1][sizes > 2].tolist(), sizes[sizes > 2].tolist(), strict=True):
                links += [(at + i, at + j) for i, j in _grown(size, lambda i, left, at=at, near=near: near(np.array([at + i]), at + left))]
            yield _pairs(table.column("doc_id"), links)

    kind = rows.schema["doc_id"].dataType.simpleString()
    return _together(rows.select("unit", "doc_id", "n", "wide")).mapInArrow(run, f"a {kind}, b {kind}")


def _near_pairs(pairs: DataFrame) -> DataFrame:
    """(node, component) of what the pairs (a, b) join, whose sets are still to be compared."""
    return materialize(connected_components(pairs, "a", "b", few=FEW), "candidates")


def _sets_of(source: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """(doc_id, n, hashes) of the wanted documents, and a few more. A bitmap of hashed ids (16 MB whatever their number) keeps most other texts out of the shuffle that follows; a join must decide."""
    upper = F.shiftright(F.xxhash64("doc_id"), 32).cast("int")
    often = source.sparkSession.sparkContext.broadcast(Bitmap.of(wanted.select(upper.alias("upper")), "upper"))

    def some(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes_of = _shingle_sets(width)
        for batch in batches:
            batch = batch.filter(pa.array(often.value.holds(batch.column("hash").to_numpy().view(np.uint64))))
            for part in slices(iter([batch]), "text", 1 << 20):
                sets = [hashes_of(t).view(np.int64) for t in part.column("text").to_pylist()]
                ends = np.cumsum([0, *map(len, sets)])
                lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate([np.empty(0, np.int64), *sets])))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(np.diff(ends)), lists], ["doc_id", "n", "hashes"])

    kind = source.schema["doc_id"].dataType.simpleString()
    return source.select("doc_id", "text", F.xxhash64("doc_id").alias("hash")).mapInArrow(some, f"doc_id {kind}, n long, hashes array<long>")


class _Sets:
    """Sets of one unit, each sorted. near(i, left) counts what those of left have in common with set i."""

    def __init__(self, sets: list[np.ndarray], similarity: float):
        values, codes = np.unique(np.concatenate(sets), return_inverse=True)
        self.sizes, self.similarity, self.holds = np.array([len(x) for x in sets]), similarity, np.zeros(len(values), bool)
        self.sets = np.split(codes.astype(np.int32), np.cumsum(self.sizes)[:-1])
        self._lay(np.arange(len(sets)))

    def _lay(self, docs: np.ndarray) -> None:
        self.place = np.full(len(self.sets), -1)
        self.place[docs] = np.arange(len(docs))
        self.flat, self.starts = np.concatenate([self.sets[k] for k in docs.tolist()]), np.r_[0, np.cumsum(self.sizes[docs])[:-1]]

    def near(self, i: int, left: np.ndarray) -> np.ndarray:
        if 2 * len(left) < len(self.starts):
            self._lay(left)
        self.holds[self.sets[i]] = True
        common = np.add.reduceat(self.holds[self.flat], self.starts, dtype=np.int64)[self.place[left]]
        self.holds[self.sets[i]] = False
        return common >= self.similarity * (self.sizes[i] + self.sizes[left] - common)


def _verified(rows: DataFrame, similarity: float) -> DataFrame:
    """(a, b) of (unit, doc_id, hashes): links that join, in each unit, all pairs whose sets have the similarity: the share of common shingles, counted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, ends in _whole_units(batches):
            links: list[tuple[int, int]] = []
            for at, end in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True):
                if end > at + 1:
                    lists = table.column("hashes").slice(at, end - at)
                    of = _Sets([np.asarray(x.values) for x in lists], similarity)
                    links += [(at + i, at + j) for i, j in _grown(end - at, of.near)]
            yield _pairs(table.column("doc_id"), links)

    kind = rows.schema["doc_id"].dataType.simpleString()
    return _together(rows.select("unit", "doc_id", "hashes")).mapInArrow(run, f"a {kind}, b {kind}")


def keep_one_of_each(docs: DataFrame, width: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """docs without near copies: of each group of texts linked by a similarity of their sets of width-word shingles, the one of the smallest id stays.

    A 64-bit fingerprint within 3 bits finds few of the pairs at a similarity of 0.8, so the blocks here are SimHashes of parts of
    the shingle set. WIDE-bit SimHashes sort out most pairs of a key that are far apart; what is left joins documents into groups of candidates, in
    which the shingle sets themselves decide, so that no text is dropped without a partner of the similarity. Copies are one row before keys are
    made. A key with more than TOGETHER documents, or a group with more than SHINGLES shingles, is dealt over blocks of which each two meet in a task:
    all pairs of a key and of a group are compared, but for those that others have joined in the task already.
    Texts without words are one group. Rows of one id count as one text (linked if any of them is), of which one row stays; rows with a null id stay. An empty
    table comes back empty; columns keep their names and order, whatever they are called.
    """
    names = {c: f"_c{i}" for i, c in enumerate(docs.columns)}
    safe = docs.select(*(F.col(f"`{c}`").alias(n) for c, n in names.items()))
    key_col = names[id_col]
    source = safe.where(F.col(key_col).isNotNull()).select(F.col(key_col).alias("doc_id"), F.col(names[text]).alias("text"))
    made = materialize(_sketches(source, width), "sketches")
    same = made.groupBy("whole", "n").agg(F.min("doc_id").alias("doc_id"))
    reps = materialize(made.join(same, ["whole", "n", "doc_id"]).select("doc_id", "n", "wide", "keys").dropDuplicates(["doc_id"]), "texts")

    keyed = reps.select("doc_id", F.explode("keys").alias("key"))
    keys = materialize(keyed.groupBy("key").agg(F.count("*").alias("m")).where("m > 1"), "keys")
    blocks = F.when(F.col("m") <= TOGETHER, 1).otherwise(F.ceil(2 * F.col("m") / TOGETHER)).cast("long").alias("blocks")
    met = keyed.join(keys.select("key", blocks), "key").join(reps.select("doc_id", "n", "wide"), "doc_id")
    candidates = _near_pairs(_near_in_keys(_dealt(met, "key", "blocks"), similarity).distinct())
    # Short texts count more than their shingles, so that a unit's comparisons are bounded too.
    weight = candidates.join(reps.select(F.col("doc_id").alias("node"), "n"), "node").groupBy("component").agg(F.sum(F.greatest("n", F.lit(SHINGLES // TOGETHER))).alias("w"))
    blocks = F.when(F.col("w") <= SHINGLES, 1).otherwise(F.ceil(2 * F.col("w") / SHINGLES)).cast("long").alias("blocks")
    places = _dealt(candidates.join(weight.select("component", blocks), "component").withColumnRenamed("node", "doc_id"), "component", "blocks")
    sets = _sets_of(source, candidates.select(F.col("node").alias("doc_id")), width).where("n > 0")
    joined = connected_components(_verified(sets.join(places, "doc_id"), similarity), "a", "b", few=FEW)
    dropped = joined.where("node <> component").select(F.col("node").alias("doc_id"))
    stay = reps.select("doc_id").join(dropped, "doc_id", "left_anti").select(F.col("doc_id").alias(key_col))
    one = Window.partitionBy(key_col).orderBy(names[text])
    kept = safe.join(stay, key_col, "left_semi").withColumn("_row", F.row_number().over(one)).where("_row = 1").drop("_row")
    return kept.union(safe.where(F.col(key_col).isNull())).select(*(F.col(n).alias(c) for c, n in names.items()))
