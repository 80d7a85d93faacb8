"""Quality rules on repetition inside a text, by a suffix array over its words.

A batch of texts is one array of words; keys hold the text too, so suffixes of different texts never tie. The
common-prefix intervals of the suffix array are the repeated word sequences; the union of their spans is the covered
part, and the deepest interval is the longest repeat. Nothing is shuffled: one pass over the table.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import suffix
from .common import WORD, slices, words_of

#: The characters counted as symbols, and the width of the windows of the base rule.
SYMBOLS = "#*$%&|<>"
WINDOW = 8


@dataclass(frozen=True)
class RepetitionLimits:
    """A text is rejected beyond these. Base: words at least, and percent of words in WINDOW-word repeats at most.

    Suffix array: repeats of min_repeat words or more may cover max_covered percent of the words, and the longest
    repeat may have max_longest words.
    """

    min_words: int = 20
    max_window_percent: int = 30
    min_repeat: int = 5
    max_covered: int = 40
    max_longest: int = 100


SCHEMA = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_covered_words long, longest_repeat long, n_repeats long"


def _measure(texts: list[str | None], limits: RepetitionLimits, ids: dict[str, int]) -> list[np.ndarray]:
    words = [words_of(t or "") for t in texts]
    counts = np.array([len(w) for w in words], np.int64)
    n = int(counts.sum())
    if len(ids) > 2_000_000:
        ids.clear()
    number = ids.setdefault
    symbols = np.fromiter((number(x, len(ids)) for w in words for x in w), np.int64, n)
    end = np.repeat(np.cumsum(counts), counts)
    text = np.repeat(np.arange(len(texts)), counts)
    found = suffix.tied_suffixes(symbols, text * (len(ids) + 1) + symbols, end, min(limits.min_repeat, WINDOW))

    def at_least(k: int) -> suffix.TiedSuffixes:
        lcp = np.where(found.lcp >= k, found.lcp, 0)
        kept = (lcp > 0) | np.r_[lcp[1:] > 0, False] if len(lcp) else np.empty(0, bool)
        return suffix.TiedSuffixes(found.start[kept], lcp[kept])

    def per_text(flags: np.ndarray) -> np.ndarray:
        return np.bincount(text[flags], minlength=len(texts))

    long = at_least(limits.min_repeat)
    wide = at_least(WINDOW)
    in_windows = np.zeros(n + 1, np.int64)
    np.add.at(in_windows, wide.start, 1)
    np.add.at(in_windows, wide.start + WINDOW, -1)
    longest = np.zeros(len(texts), np.int64)
    repeats = np.zeros(len(texts), np.int64)
    if len(long.start):
        np.maximum.at(longest, text[long.start], long.lcp)
        repeats = np.bincount(text[long.start[long.lcp == 0]], minlength=len(texts))
    return [counts, per_text(np.cumsum(in_windows[:-1]) > 0), per_text(suffix.covered(long, n)), longest, repeats]


def _plain(text: str | None) -> tuple[int, int, int]:
    text = text or ""
    lines = [x for x in text.split("\n") if WORD.search(x)]
    return len(text) - sum(map(text.count, " \t\n\v\f\r")), sum(map(text.count, SYMBOLS)), len(lines) - len(set(lines))


def measure(docs: DataFrame, text: str = "text", limits: RepetitionLimits = RepetitionLimits(), keep: tuple[str, ...] | None = None) -> DataFrame:
    """docs (or the columns in keep) with the columns of SCHEMA; columns of these names are replaced.

    Null texts count as empty; an empty text has no words. Repeated rows are measured each for itself. longest_repeat
    is in words, 0 if nothing of min_repeat words repeats; n_repeats counts the groups of equal min_repeat-word runs.
    """
    names = [f.split()[0] for f in SCHEMA.split(", ")]
    carried = [c for c in (keep or docs.columns) if c not in names or c == text]
    source = docs.select(*(F.col(f"`{c}`") for c in dict.fromkeys([*carried, text])))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema if f.name in carried), SCHEMA])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: dict[str, int] = {}
        for batch in slices(batches, text):
            texts = batch.column(text).to_pylist()
            counts, windows, cover, longest, repeats = _measure(texts, limits, ids)
            chars, signs, lines = (np.array(x, np.int64) for x in zip(*map(_plain, texts), strict=True))
            made = [counts, chars, signs, lines, windows, cover, longest, repeats]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in carried), *(pa.array(x, pa.int64()) for x in made)], [*carried, *names])

    return source.mapInArrow(run, schema)


def judge(measured: DataFrame, limits: RepetitionLimits = RepetitionLimits()) -> DataFrame:
    """Adds base_failed and kept to measure()'s rows."""
    base = (F.col("n_words") < limits.min_words) | (100 * F.col("n_repeat_words") > limits.max_window_percent * F.col("n_words"))
    over = (100 * F.col("n_covered_words") > limits.max_covered * F.col("n_words")) | (F.col("longest_repeat") > limits.max_longest)
    return measured.withColumns({"base_failed": base, "kept": ~base & ~over})


def keep_good(docs: DataFrame, text: str = "text", limits: RepetitionLimits = RepetitionLimits()) -> DataFrame:
    """The rows of docs whose text passes, with the columns of docs."""
    held = {c: f"_kept_{i}" for i, c in enumerate(docs.columns)}
    safe = docs.select(*(F.col(f"`{c}`").alias(n) for c, n in held.items()))
    passed = judge(measure(safe, held[text], limits), limits).where("kept")
    return passed.select(*(F.col(n).alias(c) for c, n in held.items()))


