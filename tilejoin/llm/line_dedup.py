"""Repeated passages of lines, found as content-defined chunks. DataFrame functions only.

A rolling hash over the hashes of the last three lines ends a chunk where it is divisible by `every`, so equal passages
are cut alike wherever they stand. A chunk of two lines or more whose bytes occur earlier (by document id, then place) is
removed; the earliest occurrence stays.

Hashes find the candidates; the bytes of candidates alone are shuffled and grouped, which is the comparison. A chunk that
a third of all documents hold is one row a task after the partial aggregation, and its joins are split by Spark where skewed.

A chunk misses a passage that too few boundaries fall into. remove_repeated_passages() can settle the lines of
repeated chunks first; it compares every two lines in a row that no such chunk holds, blank lines between them included, so a repeat
of two lines or more is found at any length and wherever it stands.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, materialize

#: Chunks longer than this are cut again, from their start.
LONGEST = 32
#: Fixed values of the rolling hash.
FACTOR, MODULUS = 31, 2147483647


def line_hashes(lines: Column) -> Column:
    """The first 32 bits of each line's MD5."""
    return F.transform(lines, lambda x: F.conv(F.substring(F.md5(x), 1, 8), 16, 10).cast("long"))


def chunk_starts(hashes: Column, every: int) -> Column:
    """The first line of each chunk, from 0, for an array of line hashes that is not empty."""

    def ends(x: Column, i: Column) -> Column:
        earlier = lambda k: F.when(i >= k, F.get(hashes, i - k)).otherwise(0)
        return ((x + FACTOR * earlier(1) + FACTOR * FACTOR * earlier(2)) % MODULUS) % every == 0

    marks = F.transform(hashes, lambda x, i: F.when(ends(x, i) & (i + 1 < F.size(hashes)), i + 1))
    return F.concat(F.array(F.lit(0)), F.filter(marks, lambda x: x.isNotNull()))


def _chunks(lines: Column, starts: Column) -> Column:
    """Structs (idx, size, body) of the chunks, idx the first line's place."""

    def pieces(start: Column, k: Column) -> Column:
        stop = F.coalesce(F.get(starts, k + 1), F.size(lines))
        return F.transform(F.sequence(start, F.greatest(start, stop - 1), F.lit(LONGEST)), lambda s: F.struct(s.alias("idx"), F.least(F.lit(LONGEST), stop - s).alias("size")))

    places = F.flatten(F.transform(starts, pieces))
    return F.transform(places, lambda c: F.struct(c.idx.alias("idx"), c["size"].alias("size"), F.array_join(F.slice(lines, c.idx + 1, c["size"]), "\n").alias("body")))


def _cut(docs: DataFrame, every: int, where: Column | None = None) -> DataFrame:
    """docs with _chunks: structs (idx, size, body, h); h is null for chunks that are never removed. Null where not `where`."""

    def hashed(c: Column) -> Column:
        multi = (c["size"] >= 2) & (F.trim(F.translate(c.body, "\n\t\r", "   ")) != "")
        return F.struct(c.idx.alias("idx"), c["size"].alias("size"), c.body.alias("body"), F.when(multi, F.xxhash64(c.body)).alias("h"))

    def chunks(lines: Column) -> Column:
        return let(line_hashes(lines), lambda hashes: let(chunk_starts(hashes, every), lambda starts: F.transform(_chunks(lines, starts), hashed)))

    made = let(F.split("_text", "\n"), chunks)
    return docs.withColumn("_chunks", made if where is None else F.when(where, made))


def _later(safe: DataFrame, listed: Callable[[DataFrame], DataFrame], settled: DataFrame | None = None, found: DataFrame | None = None) -> DataFrame:
    """(_id, _drop): structs (idx, h, body) of the parts of each text that an earlier place has; body is null where the hash is enough.

    listed gives (_id, c) of some rows of safe, c a struct that holds idx, h and body. settled: (_id, idx, h) of parts that are known to
    have an earlier place; they are not compared, and dropped with the others. found: (_id, idx, h) of all rows, where that is written already.
    """
    rest = (lambda frame: frame) if settled is None else (lambda frame: frame.join(settled, ["_id", "idx", "h"], "left_anti"))
    if found is None:
        found = materialize(rest(listed(safe.select("_id", "_text")).select("_id", "c.idx", "c.h")), "chunks")
    # A table of its own: joins with it are then of plain exchanges, of which Spark splits a hot chunk's.
    repeated = materialize(found.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h"), "repeated")
    marked = found.join(repeated, "h").select(F.col("_id").alias("_marked")).distinct()

    # The comparison: the candidates' bytes are grouped, each group with its earliest place.
    some = safe.select("_id", "_text").join(marked, F.col("_id").eqNullSafe(F.col("_marked")), "left_semi")
    candidates = rest(listed(some).select("_id", "c.idx", "c.h", "c.body")).join(repeated, "h", "left_semi").select("_id", "idx", "h", "body")
    groups = candidates.groupBy("h", "body").agg(F.min(F.struct("_id", "idx")).alias("first"), F.count("*").alias("n"))
    compared = materialize(groups.groupBy("h").agg(F.count("*").alias("bodies"), F.min("first").alias("first"), F.max("n").alias("n")), "compared")
    elsewhere = ~F.struct("_id", "idx").eqNullSafe(F.col("first"))
    # All that share a hash have the same bytes: the hash is enough from here on.
    later = found.join(compared.where("bodies = 1 and n > 1"), "h").where(elsewhere).select("_id", "idx", "h", F.lit(None).cast("string").alias("body"))
    if not compared.where("bodies > 1").isEmpty():
        mixed = candidates.join(compared.where("bodies > 1"), "h", "left_semi")
        later = later.union(mixed.join(groups.where("n > 1"), ["h", "body"]).where(elsewhere).select("_id", "idx", "h", "body"))
    if settled is not None:
        later = later.union(settled.select("_id", "idx", "h", F.lit(None).cast("string").alias("body")))
    return later.groupBy("_id").agg(F.collect_set(F.struct("idx", "h", "body")).alias("_drop")).where("_id is not null")


def _listed_chunks(frame: DataFrame, every: int) -> DataFrame:
    # The outer form: the other one would compute the chunks twice, to find out whether there are any.
    return _cut(frame, every).select("_id", F.explode_outer("_chunks").alias("c")).where("c.h is not null")


def _gone(c: Column) -> Column:
    """Whether a chunk is among those that _later() has told of its text."""
    return F.coalesce(F.exists("_drop", lambda d: (d.idx == c.idx) & (d.h == c.h) & F.coalesce(d.body == c.body, F.lit(True))), F.lit(False))


def remove_repeated_chunks(docs: DataFrame, id_col: str = "doc_id", text: str = "text", every: int = 4) -> DataFrame:
    """docs with the text without repeated chunks, and the columns n_lines, n_removed_lines (replaced if docs has them).

    A null text stays null with 0 lines; an empty text is one empty line. Rows of one id are told apart by their chunks:
    a chunk at the same place in both is no repeat. Rows with a null id count as earlier than all others and keep their text.
    A text of which all is removed is empty. All other columns of docs come back as they are.
    """
    renamed = {c: f"_c{i}" for i, c in enumerate(docs.columns) if c not in ("n_lines", "n_removed_lines")}
    safe = docs.select(*(F.col(f"`{c}`").alias(n) for c, n in renamed.items()))
    safe = safe.withColumns({"_id": F.col(renamed[id_col]), "_text": F.col(renamed[text])})

    decided = _later(safe, lambda frame: _listed_chunks(frame, every))

    touched = F.col("_drop").isNotNull()
    rebuilt = _cut(safe.join(decided, "_id", "left"), every, touched)

    def after(chunks: Column) -> Column:
        text = F.array_join(F.transform(F.filter(chunks, lambda c: ~_gone(c)), lambda c: c.body), "\n")
        return F.struct(text.alias("text"), F.aggregate(F.filter(chunks, _gone), F.lit(0), lambda n, c: n + c["size"]).alias("n_gone"))

    rebuilt = rebuilt.withColumn("_after", F.when(touched, let(F.col("_chunks"), after)))
    kept, n_gone = F.col("_after.text"), F.col("_after.n_gone")
    outcome = {
        **{c: F.when(touched, kept).otherwise(F.col("_text")) if c == text else F.col(n) for c, n in renamed.items()},
        "n_lines": F.when(F.col("_text").isNull(), 0).otherwise(F.size(F.split("_text", "\n"))).cast("long"),
        "n_removed_lines": F.when(touched, n_gone).otherwise(0).cast("long"),
    }
    return rebuilt.select(*(v.alias(c) for c, v in outcome.items()))


def _solid_places(lines: Column) -> Column:
    """The places, from 0, of the lines that are not blank."""
    solid = lambda x: F.trim(F.translate(x, "\n\t\r", "   ")) != ""
    return F.filter(F.transform(lines, lambda x, i: F.when(solid(x), i)), lambda i: i.isNotNull())


def _pairs(lines: Column) -> Column:
    """Structs (idx, body, h) of each line that is not blank with the next one that is not, and the blank ones between them."""

    def pairs(solid: Column) -> Column:
        ends = F.transform(F.slice(solid, F.lit(1), F.greatest(F.size(solid) - 1, F.lit(0))), lambda a, k: F.struct(a.alias("idx"), F.get(solid, k + 1).alias("last")))
        bodies = F.transform(ends, lambda c: F.struct(c.idx.alias("idx"), F.array_join(F.slice(lines, c.idx + 1, c["last"] - c.idx + 1), "\n").alias("body")))
        return F.transform(bodies, lambda c: F.struct(c.idx.alias("idx"), c.body.alias("body"), F.xxhash64(c.body).alias("h")))

    return let(_solid_places(lines), pairs)


def _settled(safe: DataFrame, every: int) -> DataFrame:
    """(_id, idx, h) of the pairs of lines in repeated content-defined chunks: as the chunk has an earlier place, so has each pair in it.

    The pairs are listed with the chunks, so texts are not shuffled for them. Chunks of one hash and different bytes settle nothing; their
    lines are compared.
    """
    pairs = F.transform(let(F.split("c.body", "\n"), _pairs), lambda p: F.struct((F.col("c.idx") + p.idx).alias("idx"), p.h.alias("h")))
    chunks = materialize(_listed_chunks(safe.select("_id", "_text"), every).select("_id", "c.idx", "c.h", pairs.alias("pairs")), "chunks")
    decided = materialize(_later(safe, lambda frame: _listed_chunks(frame, every), found=chunks.select("_id", "idx", "h")), "decided")
    later = decided.select("_id", F.explode("_drop").alias("d")).where("d.body is null").select("_id", "d.idx", "d.h")
    return materialize(chunks.join(later, ["_id", "idx", "h"]).select("_id", F.explode("pairs").alias("p")).select("_id", "p.idx", "p.h").distinct(), "settled")


def remove_repeated_passages(docs: DataFrame, id_col: str = "doc_id", text: str = "text", every: int | None = None) -> DataFrame:
    """docs without any passage of two lines or more that an earlier place has, and the columns n_lines, n_removed_lines (replaced if docs has them).

    With every, repeated content-defined chunks settle the lines that they hold first. What their boundaries miss, or all, is found by comparing
    every two lines in a row; the rows are the same.
    Blank lines make no passage, but belong to the one they stand in. The first place of each line always stays. Nulls, empty
    texts, repeated and null ids are treated as by remove_repeated_chunks().
    """
    renamed = {c: f"_c{i}" for i, c in enumerate(docs.columns) if c not in ("n_lines", "n_removed_lines")}
    safe = docs.select(*(F.col(f"`{c}`").alias(n) for c, n in renamed.items()))
    safe = safe.withColumns({"_id": F.col(renamed[id_col]), "_text": F.col(renamed[text])})
    split = F.split("_text", "\n")
    decided = _later(safe, lambda frame: frame.select("_id", F.explode_outer(let(split, _pairs)).alias("c")).where("c.h is not null"), None if every is None else _settled(safe, every))

    def after(lines: Column) -> Column:
        def places(solid: Column) -> Column:
            # Each pair as this row has it: rows of one id may have other texts.
            def of(d: Column) -> Column:
                last = F.when(F.array_position(solid, d.idx) > 0, F.get(solid, F.array_position(solid, d.idx).cast("int")))
                return let(last, lambda z: F.struct(d.idx.alias("idx"), z.alias("last"), d.h.alias("h"), d.body.alias("want"), F.array_join(F.slice(lines, d.idx + 1, z - d.idx + 1), "\n").alias("body")))

            same = F.filter(F.transform("_drop", of), lambda c: (F.xxhash64(c.body) == c.h) & F.coalesce(c.body == c.want, F.lit(True)) & c["last"].isNotNull())
            return F.flatten(F.transform(same, lambda c: F.sequence(c.idx, c["last"])))

        def rest(kept: Column) -> Column:
            return F.struct(F.array_join(F.transform(kept, lambda i: F.get(lines, i)), "\n").alias("text"), (F.size(lines) - F.size(kept)).alias("n_gone"))

        return let(F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), let(_solid_places(lines), places)), rest)

    touched = F.col("_drop").isNotNull()
    rebuilt = safe.join(decided, "_id", "left").withColumn("_after", F.when(touched, let(split, after)))
    outcome = {
        **{c: F.when(touched, F.col("_after.text")).otherwise(F.col("_text")) if c == text else F.col(n) for c, n in renamed.items()},
        "n_lines": F.when(F.col("_text").isNull(), 0).otherwise(F.size(split)).cast("long"),
        "n_removed_lines": F.when(touched, F.col("_after.n_gone")).otherwise(0).cast("long"),
    }
    return rebuilt.select(*(v.alias(c) for c, v in outcome.items()))


ORACLE = f"""
with lines as (
  select doc_id, text, string_split(text, chr(10)) as ls from documents
), hashed as (
  select doc_id, ls, list_transform(ls, lambda x: cast('0x' || substr(md5(x), 1, 8) as bigint)) as hs from lines where text is not null
), places as (
  select doc_id, ls, hs, unnest(range(len(ls))) as i from hashed
), marks as (
  select doc_id, ls, i, i = 0 or ((hs[i] + {FACTOR} * coalesce(case when i >= 2 then hs[i - 1] end, 0)
    + {FACTOR * FACTOR} * coalesce(case when i >= 3 then hs[i - 2] end, 0)) % {MODULUS}) % 4 = 0 as opens from places
), runs as (
  select doc_id, ls, i, max(case when opens then i end) over (partition by doc_id order by i) as s from marks
), cuts as (
  select doc_id, any_value(ls) as ls, s + {LONGEST} * ((i - s) // {LONGEST}) as idx, count(*) as size from runs group by doc_id, 3, s
), chunks as (
  select doc_id, idx, size, array_to_string(list_slice(ls, idx + 1, idx + size), chr(10)) as body from cuts
), judged as (
  select *, size >= 2 and trim(translate(body, chr(10) || chr(9) || chr(13), '   ')) <> ''
    and row_number() over (partition by body, size >= 2 order by doc_id, idx) > 1 as gone from chunks
)
select d.doc_id, case when max(gone::int) = 1 then coalesce(string_agg(case when not gone then body end, chr(10) order by idx), '') else any_value(d.text) end as text,
  cast(coalesce(sum(size), 0) as bigint) as n_lines, cast(coalesce(sum(case when gone then size end), 0) as bigint) as n_removed_lines
from documents d left join judged j on d.doc_id = j.doc_id group by d.doc_id
"""

PASSAGES_ORACLE = """
with split as (
  select doc_id, string_split(text, chr(10)) as ls from documents where text is not null
), lines as (
  select doc_id, ls, unnest(ls) as line, unnest(range(len(ls))) as i from split
), pairs as (
  select doc_id, i, lead(i) over (partition by doc_id order by i) as z, ls from lines where trim(translate(line, chr(9) || chr(13), '  ')) <> ''
), judged as (
  select doc_id, i, z, row_number() over (partition by array_to_string(list_slice(ls, i + 1, z + 1), chr(10)) order by doc_id, i) > 1 as later from pairs where z is not null
), gone as (
  select distinct doc_id, unnest(range(i, z + 1)) as i from judged where later
), sums as (
  select l.doc_id, coalesce(string_agg(case when g.i is null then line end, chr(10) order by l.i), '') as text, count(*) as n_lines, count(g.i) as n_removed_lines
  from lines l left join gone g on l.doc_id = g.doc_id and l.i = g.i group by l.doc_id
)
select d.doc_id, s.text, cast(coalesce(n_lines, 0) as bigint) as n_lines, cast(coalesce(n_removed_lines, 0) as bigint) as n_removed_lines
from documents d left join sums s on d.doc_id = s.doc_id
"""
