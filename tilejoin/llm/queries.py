"""The queries of this subpackage: name -> function of (spark, sf_dir), and name -> DuckDB SQL where SQL can express one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import line_dedup
from .common import scratch_path, table


#: The key of the registered queries; a user gives a secret one.
PII_KEY = b"tilejoin example key"


def word_bpe() -> str:
    from tilejoin import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import order_minhash as omh

    made = omh.edits(table(spark, sf_dir, "documents"))
    near = {"near_edited": omh.likeness(F.col("fp"), F.col("edited_fp")), "near_next": omh.likeness(F.col("fp"), F.col("next_fp"))}
    return made.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), omh.text_form(F.col("fp")).alias("fingerprint"), omh.text_form(F.col("edited_fp")).alias("edited_fingerprint"), *(v.alias(c) for c, v in near.items()))


def op2_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import token_files

    path = scratch_path(spark, "tokens")
    token_files.write_tokens(table(spark, sf_dir, "documents"), path, word_bpe(), end_id=1)
    return token_files.checksums(token_files.read_tokens(spark, path))


def op3_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import pii

    return pii.pseudonyms(table(spark, sf_dir, "documents").select("doc_id", "text"), PII_KEY)


def op4_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tilejoin import _tokenizer_assets

    from . import pieces

    made = pieces.encode(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"), back=True)
    return made.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids", F.sha2("text", 256).alias("decoded_sha256"))


def op5_perplexity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import perplexity

    return perplexity.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels").where("quality = 1"))


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import simhash

    found = simhash.near_duplicates(table(spark, sf_dir, "documents"), width=3, distance=3)
    return found.select("doc_id", simhash.hexadecimal("fp").alias("fingerprint"), "component_id")


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.remove_repeated_chunks(table(spark, sf_dir, "documents")).select("doc_id", "text", "n_lines", "n_removed_lines")


def op7_line_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.remove_repeated_passages(table(spark, sf_dir, "documents")).select("doc_id", "text", "n_lines", "n_removed_lines")


def op8_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import packing

    return packing.pack_documents(table(spark, sf_dir, "documents"), word_bpe(), end_id=1, capacity=4096)


def op9_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import substrings

    left = substrings.remove_repeats(table(spark, sf_dir, "documents"), length=100)
    removed = F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s.stop - s.start)
    return left.select("doc_id", "n_bytes", removed.alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import quality_rules

    measured = quality_rules.measure(table(spark, sf_dir, "documents"), keep=("doc_id",))
    return quality_rules.judge(measured).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_covered_words")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_order_minhash": op1_order_minhash,
    "op2_token_files": op2_token_files,
    "op3_pseudonyms": op3_pseudonyms,
    "op4_sentencepiece": op4_sentencepiece,
    "op5_perplexity": op5_perplexity,
    "op6_simhash": op6_simhash,
    "op7_line_dedup": op7_line_dedup,
    "op7_line_passages": op7_line_passages,
    "op8_best_fit_packing": op8_best_fit_packing,
    "op9_suffix_array_dedup": op9_suffix_array_dedup,
    "op10_quality_rules": op10_quality_rules,
}

_WORDS = r"'[^\x20\x09-\x0D]+'"


def _windows(size: int) -> str:
    """SQL of (doc_id, i): starts of word windows that occur twice or more in their text."""
    rows = f"select doc_id, i, list(word) over (partition by doc_id order by i rows between current row and {size - 1} following) as l from p"
    return f"select doc_id, i from (select doc_id, i, count(*) over (partition by doc_id, l) as c from ({rows}) where len(l) = {size}) where c > 1"


OP10_SQL = f"""
with w as (select doc_id, coalesce(text, '') as t, regexp_extract_all(coalesce(text, ''), {_WORDS}) as ws from documents),
p as (select doc_id, unnest(ws) as word, unnest(range(len(ws))) as i from w),
c8 as (select doc_id, count(distinct j) as n from (select doc_id, unnest(range(i, i + 8)) as j from ({_windows(8)})) group by 1),
c5 as (select doc_id, count(distinct j) as n from (select doc_id, unnest(range(i, i + 5)) as j from ({_windows(5)})) group by 1),
far as (select distinct doc_id from ({_windows(101)})),
m as (select w.doc_id, len(ws) as n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0) as word_chars,
    length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) as n_symbols,
    list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, {_WORDS})) as ls, coalesce(c8.n, 0) as n_repeat_words, coalesce(c5.n, 0) as n_covered_words, far.doc_id is not null as far
  from w left join c8 using (doc_id) left join c5 using (doc_id) left join far using (doc_id))
select doc_id, cast(n_words as bigint) as n_words, cast(word_chars as bigint) as word_chars, cast(n_symbols as bigint) as n_symbols, cast(len(ls) - len(list_distinct(ls)) as bigint) as n_dup_lines,
  cast(n_repeat_words as bigint) as n_repeat_words, n_words < 20 or 100 * n_repeat_words > 30 * n_words as base_failed,
  not (n_words < 20 or 100 * n_repeat_words > 30 * n_words) and 100 * n_covered_words <= 40 * n_words and not far as kept, cast(n_covered_words as bigint) as n_covered_words
from m"""

OP9_SQL = """
with h as (select doc_id, hex(encode(coalesce(text, ''))) as x, octet_length(encode(coalesce(text, ''))) as n from documents),
blocks as (select doc_id, b, substr(x, 2000 * b + 1, 2198) as y, least(n - 99 - 1000 * b, 1000) as m from (select doc_id, x, n, unnest(range((n + 900) // 1000)) as b from h where n >= 100)),
w as (select doc_id, 1000 * b + k as i, md5(substr(y, 2 * k + 1, 200)) as body from (select doc_id, b, y, unnest(range(m)) as k from blocks)),
later as (select doc_id, i from (select doc_id, i, row_number() over (partition by body order by doc_id, i) as r from w) where r > 1),
marked as (select doc_id, i, case when i <= lag(i) over (partition by doc_id order by i) + 100 then 0 else 1 end as opens from later),
numbered as (select doc_id, i, sum(opens) over (partition by doc_id order by i) as s from marked),
spans as (select doc_id, s, min(i) as a, max(i) + 100 as b from numbered group by doc_id, s),
parts as (select doc_id, s, coalesce(lag(b) over (partition by doc_id order by s), 0) as a, a as b from spans
  union all select doc_id, 1000000000, max(b), null from spans group by doc_id),
kept as (select doc_id, string_agg(substr(h.x, 2 * p.a + 1, 2 * (coalesce(p.b, h.n) - p.a)), '' order by s) as x from parts p join h using (doc_id) group by doc_id),
sums as (select doc_id, sum(b - a) as n_removed, count(*) as n_spans from spans group by doc_id)
select h.doc_id, cast(h.n as bigint) as n_bytes, cast(coalesce(n_removed, 0) as bigint) as n_removed, cast(coalesce(n_spans, 0) as bigint) as n_spans, sha256(unhex(coalesce(kept.x, h.x))) as kept_sha256
from h left join sums using (doc_id) left join kept using (doc_id)"""

ORACLE_SQL: dict[str, str] = {
    "op7_line_dedup": line_dedup.ORACLE,
    "op7_line_passages": line_dedup.PASSAGES_ORACLE,
    "op9_suffix_array_dedup": OP9_SQL,
    "op10_quality_rules": OP10_SQL,
}
