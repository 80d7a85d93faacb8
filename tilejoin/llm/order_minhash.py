"""Order MinHash fingerprints of texts: like MinHash, but sensitive to the order of what it samples. DataFrame functions only.

A text's words give k-mers; equal ones are numbered in text order, so repeats count. Each of `components` hash orders selects
the `sampled` smallest numbered k-mers; kept in the order of the text and hashed together they are one component of the
fingerprint. Orders come from RINGS permutations of the hash values, each counted from several anchors on a ring, so that
one sort serves several orders.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import let, whole_numbers

#: Permutations of the hash values: odd factors, powers of one fixed value.
RINGS, FACTOR = 4, 0x9E3779B97F
#: Words longer than this are taken as single characters: texts in scripts without blanks, encoded data.
LONGEST_WORD = 24
#: Bits of a numbered k-mer's hash and of its place, packed in a positive long. Places count modulo 2**24 words.
HASH_BITS, PLACE_BITS = 39, 24
#: Ranges of ids at most, and rows in one if there are fewer.
MOST_RANGES, RANGE_ROWS = 65536, 4096


def _numbered(kmers: Column) -> Column:
    """A hash of each k-mer and of how many equal ones stand before it."""
    place = (1 << PLACE_BITS) - 1

    def number(kmers: Column) -> Column:
        packed = F.sort_array(F.transform(kmers, lambda x, i: F.shiftleft(F.shiftrightunsigned(x, 64 - HASH_BITS), PLACE_BITS).bitwiseOR(i.cast("long"))))

        def runs(s: Column) -> Column:
            same = lambda i: F.shiftrightunsigned(F.get(s, i), PLACE_BITS) == F.shiftrightunsigned(F.get(s, i - 1), PLACE_BITS)
            starts = F.filter(F.sequence(F.lit(0), F.size(s) - 1), lambda i: (i == 0) | ~same(i))
            counts = let(starts, lambda a: F.flatten(F.transform(a, lambda x, j: F.sequence(F.lit(0), F.coalesce(F.get(a, j + 1), F.size(s)) - x - 1))))
            back = F.sort_array(F.zip_with(s, counts, lambda x, n: F.shiftleft(x.bitwiseAND(place), 32).bitwiseOR(n.cast("long"))))
            return F.zip_with(kmers, back, lambda x, y: F.xxhash64(x, y.bitwiseAND(0xFFFFFFFF)))

        return let(packed, runs)

    once = F.size(F.array_distinct(kmers)) == F.size(kmers)
    return F.when(once, F.transform(kmers, lambda x: F.xxhash64(x, F.lit(0).cast("long")))).otherwise(number(kmers))


def fingerprint(text: Column, k: int = 5, components: int = 32, sampled: int = 2) -> Column:
    """An array of `components` ints; empty for a text without words (null counts as empty).

    Words are what white space of ASCII parts; one of over LONGEST_WORD characters counts as so many words of one character. With fewer
    than k words the whole sequence is the only k-mer; with fewer than `sampled` k-mers each component holds all of them. components is a
    power of two of RINGS or more.
    """
    if components & (components - 1) or components < RINGS:
        raise ValueError(f"components must be a power of two, {RINGS} or more")
    each = components // RINGS
    anchors = F.array(*(F.lit(j << (HASH_BITS + PLACE_BITS - each.bit_length() + 1)).cast("long") for j in range(each)))
    words = F.filter(F.split(F.coalesce(text, F.lit("")), r"[\x20\x09-\x0D]+"), lambda w: w != "")
    apart = lambda ws: F.flatten(F.transform(ws, lambda w: F.when(F.length(w) > LONGEST_WORD, F.filter(F.split(w, ""), lambda c: c != "")).otherwise(F.array(w))))
    short = let(words, lambda ws: F.when(F.exists(ws, lambda w: F.length(w) > LONGEST_WORD), apart(ws)).otherwise(ws))
    hashes = F.transform(short, lambda w: F.xxhash64(w))
    kmers = lambda h: F.transform(F.sequence(F.lit(1), F.greatest(F.size(h) - k + 1, F.lit(1))), lambda i: F.xxhash64(F.slice(h, i, F.lit(k))))
    mask = (1 << HASH_BITS) - 1

    def pack(v: Column, factor: int) -> Column:
        """Hash and place of each numbered k-mer, the hash permuted."""
        return F.transform(v, lambda x, i: F.shiftleft((F.shiftrightunsigned(x, 64 - HASH_BITS) * F.lit(factor)).bitwiseAND(mask), PLACE_BITS).bitwiseOR(F.pmod(i, F.lit(1 << PLACE_BITS)).cast("long")))

    def sample(own: Column, ring: Column) -> Column:
        def one(anchor: Column, j: Column) -> Column:
            first = F.array_position(ring, anchor).cast("int") - 1 - j
            taken = F.transform(F.sequence(F.lit(0), F.least(F.lit(sampled), F.size(own)) - 1), lambda t: F.get(own, F.pmod(first + t, F.size(own))))
            placed = F.sort_array(F.transform(taken, lambda x: F.shiftleft(x.bitwiseAND((1 << PLACE_BITS) - 1), HASH_BITS).bitwiseOR(F.shiftrightunsigned(x, PLACE_BITS))))
            return F.xxhash64(F.transform(placed, lambda x: x.bitwiseAND(mask))).bitwiseAND(0xFFFFFFFF)

        return F.transform(anchors, one)

    def ring_of(numbered: Column, r: int) -> Column:
        factor = pow(FACTOR, r, 1 << 24) | 1  # the product of a hash and a factor fits a long
        return let(pack(numbered, factor), lambda v: let(F.sort_array(v), lambda own: let(F.sort_array(F.concat(v, anchors)), lambda ring: sample(own, ring))))

    def all_of(h: Column) -> Column:
        return let(kmers(h), lambda x: let(_numbered(x), lambda v: F.concat(*(ring_of(v, r) for r in range(RINGS)))))

    return let(hashes, lambda h: F.when(F.size(h) > 0, all_of(h)).otherwise(F.array().cast("array<bigint>")))


def text_form(fp: Column) -> Column:
    """A fingerprint as 8 hexadecimal digits a component."""
    return F.array_join(F.transform(fp, lambda x: F.lower(F.lpad(F.hex(x), 8, "0"))), "")


def likeness(a: Column, b: Column) -> Column:
    """The share of equal components, from 0 to 1; 1 for two texts without words, 0 for one."""
    same = F.size(F.filter(F.zip_with(a, b, lambda x, y: x.eqNullSafe(y)), lambda x: x))
    return same / F.greatest(F.size(a), F.size(b), F.lit(1)) + F.when((F.size(a) == 0) & (F.size(b) == 0), 1.0).otherwise(0.0)


def _literal(values: list[int]) -> Column:
    return F.expr(f"cast(split('{','.join(map(str, values))}', ',') as array<bigint>)")


def _range_of(id_: Column, bounds: list[int]) -> Column:
    """How many bounds are not above the id (-1: a null id), by bisection of a constant array."""
    if not bounds:
        return F.when(id_.isNull(), -1).otherwise(0)
    values, steps = _literal(bounds), len(bounds).bit_length()
    halve = lambda low, s: F.when((low + s <= len(bounds)) & (F.get(values, low + s - 1) <= id_), low + s).otherwise(low)
    sizes = F.array(*(F.lit(1 << s) for s in reversed(range(steps))))
    return F.when(id_.isNull(), -1).otherwise(F.aggregate(sizes, F.lit(0), halve))


def with_next(docs: DataFrame, id_col: str, carried: list[str], order: list[str]) -> DataFrame:
    """docs with _next: a struct of the carried columns of the row after it in descending order of ids; the first follows the last.

    Rows of one id, and rows with a null id (the last), are ordered by `order`. Ids are cut at quantiles into ranges of about RANGE_ROWS
    rows; the first row of a range is sent to the one before it as well, so no task needs more than its range.
    """
    ids = docs.select(F.col(id_col).cast("long").alias("id"))
    ranges = min(MOST_RANGES, math.ceil(max(1, ids.count()) / RANGE_ROWS))
    bounds: list[int] = []
    if ranges > 1:
        shares = F.expr(f"cast(split('{','.join(repr(i / ranges) for i in range(1, ranges))}', ',') as array<double>)")
        bounds = sorted(set(ids.agg(F.percentile_approx("id", shares, max(10_000, 4 * ranges)).alias("b")).first()["b"] or []))
    own = docs.withColumn("_range", _range_of(F.col(id_col).cast("long"), bounds))
    heads = dict(own.groupBy("_range").agg(F.max(F.col(id_col).cast("long"))).collect())
    present = sorted(heads, reverse=True)
    before = {r: present[i - 1] for i, r in enumerate(present)}  # the top range's first row follows the last row
    every = range(-1, len(bounds) + 1)
    head = F.get(_literal([heads.get(r) or 0 for r in every]), F.col("_range") + 1)
    to = F.get(_literal([before.get(r, 0) for r in every]), F.col("_range") + 1)
    is_head = F.col(id_col).isNull() | (F.col(id_col).cast("long") == head)
    twice = F.when(is_head, F.array(F.struct(F.col("_range").cast("long").alias("r"), F.lit(False).alias("guest")), F.struct(to.alias("r"), F.lit(True).alias("guest"))))
    sent = own.withColumn("_to", F.explode(F.coalesce(twice, F.array(F.struct(F.col("_range").cast("long").alias("r"), F.lit(False).alias("guest"))))))
    # One range a partition: ranges dealt by hash would share some tasks and leave others empty.
    dealt = sent.withColumns({"_guest": F.col("_to.guest"), "_at": (F.col("_to.r") + 1).cast("int")}).drop("_to").repartitionById(len(bounds) + 2, "_at")
    inside = Window.partitionBy("_at").orderBy("_guest", F.col(id_col).desc_nulls_last(), *order)
    followed = dealt.withColumn("_next", F.lead(F.struct(*carried)).over(inside))
    return followed.where("not _guest").drop("_at", "_guest", "_range")


def edits(docs: DataFrame, id_col: str = "doc_id", text: str = "text", k: int = 5, components: int = 32, sampled: int = 2) -> DataFrame:
    """(doc_id, n_chars, edited, fp, edited_fp, next_fp): each text, and the text with its last third replaced by the next one's beginning.

    The last floor(n_chars / 3) code points give way to the first as many, or all, of the next document in descending order of ids.
    Ids are whole numbers (ValueError otherwise), null ones the last. Null texts count as empty. Repeated rows follow each other. Other
    columns are not carried. An empty table gives no rows.
    """
    source = docs.select(whole_numbers(docs, id_col).alias("doc_id"), F.coalesce(F.col(f"`{text}`"), F.lit("")).alias("text"))
    marked = source.withColumn("fp", fingerprint(F.col("text"), k, components, sampled))
    rows = with_next(marked, "doc_id", ["text", "fp"], ["text"])
    third = F.floor(F.length("text") / 3).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), F.length("text") - third), F.substring(F.col("_next.text"), F.lit(1), third))
    made = rows.select("doc_id", F.length("text").cast("long").alias("n_chars"), edited.alias("edited"), "fp", F.col("_next.fp").alias("next_fp"))
    return made.withColumn("edited_fp", fingerprint(F.col("edited"), k, components, sampled))
