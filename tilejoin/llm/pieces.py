"""SentencePiece encoding and decoding on a relational lattice of pieces.

Texts are cut into words where no piece can cross. The lattice of a word is a table: its substrings of bounded length are
exploded and joined to the piece table, and the edges are grouped by word. A fold with Spark's aggregate() walks the
lattice: for a unigram model it is Viterbi's best path; for a byte-pair model, whose library does not take the best path but merges
the best neighbours first, the fold merges edges in that order. Characters without a piece fall back to their bytes.

Encoding a table takes the lattice over its `table_words` most frequent words, a table of bounded size that is broadcast; a
word outside it is folded by the same rule in the task that meets it. Documents are not shuffled.
"""

from __future__ import annotations

import heapq
import re
from array import array
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import let, materialize, slices

SPACE = "▁"
#: Words longer than this are folded in the task that meets them, on a heap.
LONGEST_WORD = 48


@dataclass(frozen=True)
class PieceModel:
    """Normal pieces with ids and scores, the ids of the 256 bytes, and the kind of model: 'bpe' or 'unigram'."""

    pieces: dict[str, tuple[int, float]]
    bytes_: tuple[int, ...]
    kind: str
    prefix: bool
    unknown: int

    @staticmethod
    @lru_cache(maxsize=4)
    def load(path: str) -> "PieceModel":
        from sentencepiece import SentencePieceProcessor, sentencepiece_model_pb2

        proto = sentencepiece_model_pb2.ModelProto()
        with open(path, "rb") as file:
            proto.ParseFromString(file.read())
        if proto.normalizer_spec.remove_extra_whitespaces or proto.normalizer_spec.precompiled_charsmap:
            raise ValueError("only models that leave texts as they are")
        model = SentencePieceProcessor(model_file=path)
        every = range(model.get_piece_size())
        odd = {i for i in every if model.is_byte(i) or model.is_control(i) or model.is_unknown(i) or model.is_unused(i)}
        pieces = {model.id_to_piece(i): (i, model.get_score(i)) for i in every if i not in odd}
        held = tuple(model.piece_to_id(f"<0x{b:02X}>") for b in range(256)) if proto.trainer_spec.byte_fallback else ()
        kind = {1: "unigram", 2: "bpe"}[proto.trainer_spec.model_type]
        return PieceModel(pieces, held, kind, proto.normalizer_spec.add_dummy_prefix, model.unk_id())

    @property
    def longest(self) -> int:
        return max(map(len, self.pieces))

    def word_pattern(self) -> str:
        """A regular expression of words: blanks and what follows up to the next blank, cut further where no piece crosses."""
        inner = {a + b for p in self.pieces for a, b in zip(p, p[1:], strict=False)}
        if any(b == SPACE and a != SPACE for a, b in inner):
            return r"(?s).+"
        if any("\n" in pair for pair in inner):
            return f"{SPACE}*[^{SPACE}]+|{SPACE}+"
        return f"{SPACE}*[^{SPACE}\n]+|{SPACE}+|\n+"

    def table(self, spark: SparkSession) -> DataFrame:
        """(piece, id, score): as many rows as the model has pieces."""
        return spark.createDataFrame([(p, i, s) for p, (i, s) in self.pieces.items()], "piece string, id int, score double")

    def of_character(self, c: str) -> list[int]:
        if c in self.pieces:
            return [self.pieces[c][0]]
        return [self.bytes_[b] for b in c.encode()] if self.bytes_ else [self.unknown]

    def fold(self, word: str) -> list[int]:
        """The ids of one word: the rule of the folds, in Python, with a heap so that a word of any length takes n log n."""
        if self.kind == "unigram":
            return self._best_path(word)
        n, pieces = len(word), self.pieces
        if n <= 24:
            parts = list(word)
            while len(parts) > 1:
                found = [(pieces[x][1], -i) for i, x in enumerate(map(add, parts, parts[1:])) if x in pieces]
                if not found:
                    break
                i = -max(found)[1]
                parts[i : i + 2] = [parts[i] + parts[i + 1]]
            return [x for t in parts for x in ((pieces[t][0],) if t in pieces else self.of_character(t))]
        text, after, before = list(word), list(range(1, n + 1)), list(range(-1, n - 1))
        heap: list[tuple[float, int, str]] = []

        def offer(i: int) -> None:
            j = after[i]
            if j < n:
                joined = text[i] + text[j]
                if joined in pieces:
                    heapq.heappush(heap, (-pieces[joined][1], i, joined))

        for i in range(n - 1):
            offer(i)
        while heap:
            _, i, joined = heapq.heappop(heap)
            j = after[i] if text[i] else n
            if j >= n or text[i] + text[j] != joined:
                continue
            text[i], text[j] = joined, ""
            after[i] = after[j]
            if after[j] < n:
                before[after[j]] = i
            offer(i)
            if before[i] >= 0:
                offer(before[i])
        return [x for t in text if t for x in ([pieces[t][0]] if t in pieces else self.of_character(t))]

    def _best_path(self, word: str) -> list[int]:
        low = min(s for _, s in self.pieces.values()) - 10.0
        best: list[tuple[float, int]] = [(0.0, 0)]
        for end in range(1, len(word) + 1):
            options = [(best[a][0] + self.pieces[word[a:end]][1], a) for a in range(max(0, end - self.longest), end) if word[a:end] in self.pieces]
            if word[end - 1] not in self.pieces:
                options.append((best[end - 1][0] + low, end - 1))
            best.append(max(options, key=lambda o: (o[0], -o[1])))
        out: list[str] = []
        end = len(word)
        while end:
            out.append(word[best[end][1] : end])
            end = best[end][1]
        return [x for t in reversed(out) for x in ([self.pieces[t][0]] if t in self.pieces else self.of_character(t))]


def lattice(words: DataFrame, model: PieceModel) -> DataFrame:
    """(word, edges): for each word the structs (start, size, score, id) of the pieces in it, by start and size."""
    sizes = F.expr(f"transform(sequence(0, length(word) - 1), a -> transform(sequence(1, least({model.longest}, length(word) - a)), s -> struct(a as start, s as size)))")
    cut = words.select("word").where("word <> ''").withColumn("e", F.explode(F.flatten(sizes)))
    parts = cut.select("word", "e.start", "e.size", F.expr("substring(word, e.start + 1, e.size)").alias("piece"))
    edges = parts.join(F.broadcast(model.table(words.sparkSession)), "piece")  # the piece table is the model's, not the data's
    grouped = edges.groupBy("word").agg(F.sort_array(F.collect_list(F.struct("start", "size", "score", "id"))).alias("edges"))
    return words.select("word").join(grouped, "word", "left").withColumn("edges", F.coalesce("edges", F.array().cast("array<struct<start:int,size:int,score:double,id:int>>")))


def _merge_fold(word: Column, edges: Column) -> Column:
    """Structs (start, size) after merging neighbours: the highest score first, the leftmost of equals."""
    singles = F.transform(F.sequence(F.lit(0), F.length(word)), lambda i: i)

    def step(cuts: Column, _: Column) -> Column:
        pairs = F.filter(
            edges, lambda e: F.array_contains(cuts, e.start) & F.array_contains(cuts, e.start + e["size"]) & (F.size(F.filter(cuts, lambda c: (c > e.start) & (c < e.start + e["size"]))) == 1)
        )
        best = F.array_min(F.transform(pairs, lambda e: F.struct((-e.score).alias("cost"), e.start.alias("start"), e["size"].alias("size"))))
        return let(best, lambda b: F.when(b.isNull(), cuts).otherwise(F.filter(cuts, lambda c: ~((c > b.start) & (c < b.start + b["size"])))))

    cuts = F.aggregate(F.sequence(F.lit(1), F.greatest(F.length(word) - 1, F.lit(1))), singles, step)
    return let(cuts, lambda c: F.transform(F.slice(c, 1, F.size(c) - 1), lambda a, i: F.struct(a.alias("start"), (F.get(c, i + 1) - a).alias("size"))))


def _viterbi_fold(word: Column, edges: Column, floor: float) -> Column:
    """Structs (start, size) of the path of the highest sum of scores, of equals the longest last piece."""
    n = F.length(word)
    state = "array<struct<score:double,back:int>>"
    singles = F.transform(F.sequence(F.lit(0), n - 1), lambda a: F.struct(a.alias("start"), F.lit(1).alias("size"), F.lit(floor).alias("score")))
    known = F.transform(F.filter(edges, lambda e: e["size"] == 1), lambda e: e.start)
    spare = F.filter(singles, lambda s: ~F.array_contains(known, s.start))
    every = F.concat(F.transform(edges, lambda e: F.struct(e.start.alias("start"), e["size"].alias("size"), e.score.alias("score"))), spare)

    def step(best: Column, end: Column) -> Column:
        options = F.transform(
            F.filter(every, lambda e: e.start + e["size"] == end), lambda e: F.struct((F.get(best, e.start).score + e.score).alias("score"), (-e.start).alias("order"), e.start.alias("back"))
        )
        return let(F.array_max(options), lambda o: F.concat(best, F.array(F.struct(o.score.alias("score"), o.back.alias("back")))))

    best = F.aggregate(F.sequence(F.lit(1), n), F.array(F.struct(F.lit(0.0).alias("score"), F.lit(0).alias("back"))).cast(state), step)

    def back(path: Column, _: Column, best: Column) -> Column:
        at = F.coalesce(F.get(path, F.lit(0)).start, n)
        found = F.struct(F.get(best, at).back.alias("start"), (at - F.get(best, at).back).alias("size"))
        return F.when(at == 0, path).otherwise(F.concat(F.array(found), path))

    empty = F.array().cast("array<struct<start:int,size:int>>")
    return let(best, lambda b: F.aggregate(F.sequence(F.lit(1), n), empty, lambda path, i: back(path, i, b)))


def encode_words(words: DataFrame, model: PieceModel) -> DataFrame:
    """(word, ids) of distinct words of up to LONGEST_WORD characters; an empty word has no ids."""
    spark, floor = words.sparkSession, min(s for _, s in model.pieces.values()) - 10.0
    edges = F.col("edges")
    path = _merge_fold(F.col("word"), edges) if model.kind == "bpe" else _viterbi_fold(F.col("word"), edges, floor)
    folded = lattice(words, model).withColumn("path", F.when(F.length("word") > 0, path))
    tokens = folded.select("word", F.posexplode("path").alias("at", "t")).select("word", "at", F.expr("substring(word, t.start + 1, t.size)").alias("piece"))
    known = tokens.join(F.broadcast(model.table(spark).select("piece", "id")), "piece", "left")
    raw = F.encode("piece", "UTF-8")
    places = F.transform(F.sequence(F.lit(1), F.octet_length("piece")), lambda i: F.conv(F.hex(F.substring(raw, i, F.lit(1))), 16, 10).cast("int"))
    spelt = F.transform(places, lambda b: F.get(F.array(*map(F.lit, model.bytes_)), b)) if model.bytes_ else F.array(F.lit(model.unknown))
    ids = known.select("word", "at", F.when(F.col("id").isNotNull(), F.array("id")).otherwise(spelt).alias("ids"))
    return ids.groupBy("word").agg(F.flatten(F.transform(F.sort_array(F.collect_list(F.struct("at", "ids"))), lambda x: x.ids)).alias("ids"))


class WordCutter:
    """Words of texts, as keys that need no copying: what stands between two blanks is a word that a blank begins, one with a line end in front has none.

    Texts where blanks meet or that hold the marks used here are cut by the model's pattern; their words have a zero in front.
    """

    def __init__(self, model: PieceModel):
        pattern = model.word_pattern()
        self.find, self.prefix = re.compile(pattern).findall, model.prefix
        self.simple = model.prefix and pattern.endswith("\n+")

    def keys(self, text: str | None) -> list[str]:
        if not text:
            return []
        if self.simple and "\x00" not in text and SPACE not in text and text[0] != " ":
            marked = text.replace("\n", " \n")
            if "  " not in marked:
                return marked.split(" ")
        return ["\x00" + w for w in self.find((SPACE if self.prefix else "") + text.replace(" ", SPACE))]

    @staticmethod
    def word(key: str) -> str:
        first = key[:1]
        return key[1:] if first == "\x00" else key if first == "\n" else SPACE + key

    @staticmethod
    def key(word: str) -> str:
        """The key of a word as the simple way has it."""
        return word[1:] if word[:1] == SPACE else word


class Merger:
    """The byte-pair fold over many words in lockstep: each step merges the best neighbours of every word that has any.

    Pairs of pieces that make a piece are in a table with open addressing, sized by the model.
    """

    LONGEST, TOGETHER = 24, 4096
    of: dict[str, "Merger"] = {}

    def __init__(self, model: PieceModel):
        self.model, pieces = model, model.pieces
        number = {p: i for i, p in enumerate(pieces)}
        self.ids = np.array([i for i, _ in pieces.values()], np.int32)
        score = np.array([s for _, s in pieces.values()])
        self.rank = np.searchsorted(np.unique(-score), -score).astype(np.int32)
        self.none = np.int32(len(pieces))
        single = sorted((ord(p), i) for p, i in number.items() if len(p) == 1)
        self.points, self.single = (np.array(x, np.int64) for x in zip(*single, strict=True))
        pairs = [(number[p[:k]], number[p[k:]], i) for p, i in number.items() for k in range(1, len(p)) if p[:k] in number and p[k:] in number]
        left, right, made = (np.array(x, np.int64) for x in zip(*pairs, strict=True))
        key, self.bits = left * len(pieces) + right, max(10, len(pairs).bit_length() + 3)
        self.keys, self.to = np.full(1 << self.bits, -1, np.int64), np.zeros(1 << self.bits, np.int64)
        waiting, self.probes = np.arange(len(key)), 0
        while len(waiting):
            slot = self._slot(key[waiting], self.probes)
            free = np.flatnonzero(self.keys[slot] < 0)
            slots, first = np.unique(slot[free], return_index=True)
            chosen = waiting[free[first]]
            self.keys[slots], self.to[slots] = key[chosen], made[chosen]
            waiting = np.setdiff1d(waiting, chosen)
            self.probes += 1

    def _slot(self, key: np.ndarray, probe: int) -> np.ndarray:
        mixed = key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return ((mixed >> np.uint64(64 - self.bits)).astype(np.int64) + probe) & ((1 << self.bits) - 1)

    def _joined(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """The piece that two make, -1 for none; a left or right of -1 makes none."""
        key = left * len(self.model.pieces) + right
        out = np.full(len(key), -1, np.int64)
        live = np.flatnonzero((left >= 0) & (right >= 0))
        for probe in range(self.probes):
            slot = self._slot(key[live], probe)
            held = self.keys[slot]
            hit = held == key[live]
            out[live[hit]] = self.to[slot[hit]]
            live = live[~hit & (held >= 0)]
            if not len(live):
                break
        return out

    def fold(self, words: list[str]) -> list[bytes]:
        out: list[bytes | None] = [None] * len(words)
        order = sorted((i for i, w in enumerate(words) if 0 < len(w) <= self.LONGEST), key=lambda i: len(words[i]))
        for at in range(0, len(order), self.TOGETHER):
            self._fold_some([words[i] for i in order[at : at + self.TOGETHER]], order[at : at + self.TOGETHER], out)
        return [array("i", self.model.fold(w)).tobytes() if x is None else x for w, x in zip(words, out, strict=True)]

    def _fold_some(self, words: list[str], places: list[int], out: list[bytes | None]) -> None:
        sizes = np.array([len(w) for w in words])
        width = int(sizes[-1])
        points = np.frombuffer("".join(words).encode("utf-32-le"), "<u4").astype(np.int64)
        found = np.minimum(np.searchsorted(self.points, points), len(self.points) - 1)
        number = np.where(self.points[found] == points, self.single[found], -2)
        parts = np.full((len(words), width + 1), -1, np.int64)
        inside = np.arange(width + 1) < sizes[:, None]
        parts[inside] = number
        rows = np.flatnonzero(~(parts == -2).any(axis=1))  # characters without a piece: left to the fold of one word
        parts, sizes = parts[rows], sizes[rows]
        if not len(rows):
            return
        made = self._joined(parts[:, :-1].ravel(), parts[:, 1:].ravel()).reshape(len(rows), width)
        rank = np.where(made >= 0, self.rank[made], self.none)
        live, column = np.arange(len(rows)), np.arange(width)
        while True:
            best = rank[live].argmin(axis=1)
            some = rank[live, best] < self.none
            live, best = live[some], best[some]
            if not len(live):
                break
            joined = made[live, best]
            # What follows the merged pair moves up by one place.
            later = column[None, :] > best[:, None]
            moved = parts[live]
            moved[:, :-1] = np.where(later, moved[:, 1:], moved[:, :-1])
            moved[:, -1] = -1
            moved[np.arange(len(live)), best] = joined
            parts[live] = moved
            for table, empty in ((made, -1), (rank, self.none)):
                kept = table[live]
                kept[:, :-1] = np.where(later[:, :-1], kept[:, 1:], kept[:, :-1])
                kept[:, -1] = empty
                table[live] = kept
            sizes[live] -= 1
            for at in (best - 1, best):
                ok = np.flatnonzero((at >= 0) & (at < width))
                row, at = live[ok], at[ok]
                new = self._joined(parts[row, at], parts[row, at + 1])
                made[row, at], rank[row, at] = new, np.where(new >= 0, self.rank[new], self.none)
        flat = self.ids[parts[parts >= 0]].tobytes()
        ends = np.cumsum(sizes * 4).tolist()
        for row, a, b in zip(rows.tolist(), [0, *ends], ends, strict=False):
            out[places[row]] = flat[a:b]


class WordMemory:
    """Ids of words outside the table, folded when first met: two generations of bounded size for each worker."""

    of: dict[str, "WordMemory"] = {}

    def __init__(self, model: PieceModel, most: int = 200_000):
        self.merger = Merger(model) if model.kind == "bpe" else None
        self.model, self.most, self.near, self.before = model, most, {}, {}

    def learn(self, keys: set[str]) -> dict[str, bytes]:
        """The ids of all these keys."""
        found = {k: x for k in keys if (x := self.near.get(k) or self.before.get(k)) is not None}
        new = [k for k in keys if k not in found]
        words = [WordCutter.word(k) for k in new]
        made = self.merger.fold(words) if self.merger else [array("i", self.model.fold(w)).tobytes() for w in words]
        found.update(zip(new, made, strict=True))
        if len(self.near) + len(found) > self.most:
            self.before, self.near = self.near, {}
        self.near.update(found)
        return found


def _speller(model: PieceModel):
    spell = {i: p.replace(SPACE, " ").encode() for p, (i, _) in model.pieces.items()} | {i: bytes([b]) for b, i in enumerate(model.bytes_)} | {model.unknown: " ⁇ ".encode()}

    def text(ids: list[int]) -> str:
        out = b"".join(map(spell.__getitem__, ids)).decode("utf-8", "replace")
        return out[1:] if model.prefix and out[:1] == " " else out

    return text


def _frequent(counts: DataFrame, most: int) -> DataFrame:
    """(word) of the commonest words, `most` at most: those above a count that a histogram of counts tells, so that no task sorts them all."""
    size = F.floor(F.log2("n") * 8).cast("int")
    total, least = 0, None
    for s, n in sorted(counts.groupBy(size.alias("s")).agg(F.count("*").alias("m")).collect(), reverse=True):  # some hundred rows
        if total + n > most:
            break
        total, least = total + n, s
    return counts.where(F.lit(False) if least is None else size >= least).select("word")


def encode(docs: DataFrame, path: str, table_words: int = 1 << 16, id_col: str = "doc_id", text: str = "text", back: bool = False) -> DataFrame:
    """(doc_id, ids): the library's ids of each whole text; with back, also `text`, decoded from the ids again.

    Null and empty texts have none. Repeated rows are encoded each.
    """
    model, spark = PieceModel.load(path), docs.sparkSession
    source = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text}`").alias("text"))

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, cutter = Counter(), WordCutter(model)

        def out() -> pa.RecordBatch:
            batch = pa.RecordBatch.from_arrays([pa.array(list(map(cutter.word, held)), pa.string()), pa.array(list(held.values()), pa.int64())], ["word", "n"])
            held.clear()
            return batch

        for batch in slices(batches, "text", 2 << 20):
            for t in batch.column("text").to_pylist():
                held.update(cutter.keys(t))
            if len(held) > 300_000:
                yield out()
        yield out()

    counts = source.mapInArrow(counted, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    table = encode_words(_frequent(materialize(counts.where(F.length("word") <= LONGEST_WORD), "counts"), table_words), model).toArrow()  # table_words rows of at most LONGEST_WORD characters
    known = spark.sparkContext.broadcast({WordCutter.key(w): array("i", ids).tobytes() for w, ids in zip(table.column("word").to_pylist(), table.column("ids").to_pylist(), strict=True)})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cutter, known_, spelt = WordCutter(model), known.value, _speller(model)
        memory = WordMemory.of.setdefault(path, WordMemory(model))
        for batch in slices(batches, "text", 2 << 20):
            keys = [cutter.keys(t) for t in batch.column("text").to_pylist()]
            parts = [list(map(known_.get, own)) for own in keys]
            new = memory.learn({k for own, found in zip(keys, parts, strict=True) if None in found for k, x in zip(own, found, strict=True) if x is None})
            ids = [b"".join([new[k] if x is None else x for k, x in zip(own, found, strict=True)] if None in found else found) for own, found in zip(keys, parts, strict=True)]
            ends = np.cumsum([0, *(len(x) // 4 for x in ids)])
            lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.frombuffer(b"".join(ids), "<i4")))
            columns = {"doc_id": batch.column("doc_id"), "ids": lists}
            if back:
                columns["text"] = pa.array([spelt(array("i", x).tolist()) for x in ids], pa.string())
            yield pa.RecordBatch.from_arrays(list(columns.values()), list(columns))

    return source.mapInArrow(run, f"doc_id {source.schema['doc_id'].dataType.simpleString()}, ids array<int>" + ", text string" * back)


def decode(tokens: DataFrame, path: str, *carried: str) -> DataFrame:
    """(doc_id, text, and the carried columns) of encode()'s rows. Bytes that are not UTF-8 become the replacement character."""
    model = PieceModel.load(path)
    names = list(dict.fromkeys(["doc_id", *carried]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        spelt = _speller(model)
        for batch in batches:
            lists = batch.column("ids")
            ids, bounds = lists.values.to_numpy(), lists.offsets.to_numpy().tolist()
            # One text's ids as Python numbers at a time.
            texts = [spelt(ids[a:b].tolist()) for a, b in zip(bounds, bounds[1:], strict=False)]
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(texts, pa.string())], [*names, "text"])

    source = tokens.select(*dict.fromkeys([*names, "ids"]))
    return source.mapInArrow(run, ", ".join(f"{n} {source.schema[n].dataType.simpleString()}" for n in names) + ", text string")
