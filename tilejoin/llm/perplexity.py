"""Quality by perplexity under interpolated modified Kneser-Ney models of trusted text, two a language.

Trusted texts are parted in halves by the hash of their bytes, and each half has models of its own. Any text is judged by the half that
it (and its copies) would not belong to, so no model judges what it has learned, and all trusted texts tell the threshold.

The models are of characters: n-grams of ORDER code points in a long, 16 bits a symbol: digits are one symbol, code points below PLAIN one each,
and those above share the rest. Counts of trusted text are sharded by language and n-gram; contexts, continuation counts and
lower orders are joined to them shard by shard. A document's n-grams are of two kinds. The FREQUENT commonest of the models have their
log-probabilities in a broadcast table of that fixed size, and are summed where the text is read; all others leave the text as
counts by document and n-gram, are joined to the models' tables, and are summed by document again. The split changes no result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, slices
from .substrings import Bitmap

ORDER, BITS = 4, 16
#: The share of the model of all languages in each language's: texts may quote another language.
POOLED = 0.1
SYMBOLS = 1 << BITS
#: Code points below this are symbols of their own; those above (private use, compatibility forms, further planes) share the rest.
PLAIN = 0xF000
#: N-grams whose log-probabilities are broadcast: 16 bytes each.
FREQUENT = 1 << 17
#: Model tables of up to so many rows are broadcast to their joins (about 30 bytes each); larger ones are joined by shuffle.
MOST_BROADCAST = 1 << 17
#: N-grams that are sorted at once.
TOGETHER = 1 << 20


def _grams(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """The n-gram that ends at each character, as unsigned longs, and how many characters each text has. Symbol 0 stands before a text."""
    points = [np.frombuffer((t or "").encode("utf-32-le", "replace"), "<u4") for t in texts]
    sizes = np.array([len(p) for p in points], np.int64)
    pad = np.zeros(ORDER - 1, np.uint32)
    whole = np.concatenate([x for p in points for x in (pad, p)]).astype(np.uint64)
    inside = np.ones(len(whole), bool)
    first = np.cumsum(sizes + ORDER - 1) - sizes - ORDER + 1
    for k in range(ORDER - 1):
        inside[first + k] = False
    whole = np.where(whole >= PLAIN, PLAIN + whole % (SYMBOLS - PLAIN - 1), whole)
    whole[(whole >= 0x30) & (whole <= 0x39)] = 0x30
    whole[(whole == 0) & inside] = SYMBOLS - 1  # a zero in a text is not its beginning
    code = whole.copy()
    for k in range(1, ORDER):
        code[k:] |= whole[:-k] << np.uint64(BITS * k)
    return code[inside], sizes


def _half(text: str) -> Column:
    """'0' or '1' by the hash of the text's bytes: copies are in one half."""
    return F.coalesce(F.xxhash64(F.col(f"`{text}`")).bitwiseAND(1), F.lit(0)).cast("string")


def gram_counts(docs: DataFrame, text: str = "text", group: str = "lang") -> DataFrame:
    """(model, gram, c): n-grams of all texts by model: the half and the language, or the half alone for all languages together.

    Null texts count as empty.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str | None, list[np.ndarray]] = {}
        n = 0

        def out() -> Iterator[pa.RecordBatch]:
            for model, codes in held.items():
                gram, c = np.unique(np.concatenate(codes), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array([model] * len(gram), pa.string()), pa.array(gram.view(np.int64)), pa.array(c)], ["model", "gram", "c"])
            held.clear()

        for batch in slices(batches, "text", TOGETHER):
            code, sizes = _grams(batch.column("text").to_pylist())
            for model, part in zip(batch.column("model").to_pylist(), np.split(code, np.cumsum(sizes)[:-1]), strict=True):
                held.setdefault(model, []).append(part)
            n += len(code)
            if n > TOGETHER:
                yield from out()
                n = 0
        yield from out()

    named = F.concat(_half(text), F.coalesce(F.col(f"`{group}`").cast("string"), F.lit("")))
    found = docs.select(named.alias("model"), F.col(f"`{text}`").alias("text")).mapInArrow(run, "model string, gram long, c long")
    own = materialize(found.groupBy("model", "gram").agg(F.sum("c").alias("c")), "grams")
    return own.where("length(model) > 1").union(own.groupBy(F.substring("model", 1, 1).alias("model"), "gram").agg(F.sum("c").alias("c")))


def _part(gram: Column, n: int) -> Column:
    """The last n symbols of an n-gram."""
    return gram if n == ORDER else gram.bitwiseAND((1 << BITS * n) - 1)


@dataclass
class Model:
    """Tables by order, from 1: p (model, gram, p) of seen n-grams, gamma (model, context, gamma) of seen contexts; names of the models; counts (model, gram, c) of whole n-grams."""

    counts: DataFrame
    p: dict[int, DataFrame]
    gamma: dict[int, DataFrame]
    rows: dict[int, int]
    names: DataFrame

    @property
    def small(self) -> bool:
        return max(self.rows.values()) <= MOST_BROADCAST

    def table(self, kind: str, n: int) -> DataFrame:
        """The table for a join, to be broadcast if its counted size allows."""
        df = getattr(self, kind)[n]
        return F.broadcast(df) if self.rows[n] <= MOST_BROADCAST else df


def _discounts(counts: DataFrame) -> DataFrame:
    """(model, d1, d2, d3): the modified discounts for counts of one, two and more, from the counts of counts; within 0 and the count."""
    n = counts.groupBy("model").agg(*(F.count_if(F.col("c") == k).cast("double").alias(f"n{k}") for k in (1, 2, 3, 4)))
    y = F.when(F.col("n1") > 0, F.col("n1") / (F.col("n1") + 2 * F.col("n2"))).otherwise(0.0)
    d = [F.when(F.col(f"n{k}") > 0, F.least(F.greatest(k - (k + 1) * y * F.col(f"n{k + 1}") / F.col(f"n{k}"), F.lit(0.0)), F.lit(float(k)))).otherwise(0.5) for k in (1, 2, 3)]
    return n.select("model", *(x.alias(f"d{k + 1}") for k, x in enumerate(d)))


def train(docs: DataFrame, text: str = "text", group: str = "lang") -> Model:
    """The models of all texts of docs. Of ORDER symbols, texts are counted; of fewer, the different symbols before them (the start is one)."""
    counts = {ORDER: materialize(gram_counts(docs, text, group), "counts")}
    for n in range(ORDER - 1, 0, -1):
        counts[n] = materialize(counts[n + 1].groupBy("model", _part(F.col("gram"), n).alias("gram")).agg(F.count("*").alias("c")), "counts")
    sizes = None
    for n, own in counts.items():
        row = own.agg(F.lit(n).alias("n"), F.count("*").alias("rows"))
        sizes = row if sizes is None else sizes.union(row)
    model = Model(counts[ORDER], {}, {}, {r.n: r["rows"] for r in sizes.collect()}, materialize(counts[1].select("model").distinct(), "models"))
    few = model.rows[1] <= MOST_BROADCAST
    for n in range(1, ORDER + 1):
        discounts = _discounts(counts[n])
        keyed = counts[n].join(F.broadcast(discounts) if few else discounts, "model")
        d = F.when(F.col("c") == 1, F.col("d1")).when(F.col("c") == 2, F.col("d2")).otherwise(F.col("d3"))
        keyed = keyed.select("model", "gram", "c", d.alias("d"), F.shiftrightunsigned("gram", BITS).alias("context"), _part(F.col("gram"), n - 1).alias("suffix"))
        contexts = keyed.groupBy("model", "context").agg(F.sum("c").alias("total"), (F.sum("d") / F.sum("c")).alias("gamma"))
        joined, low = keyed.join(contexts, ["model", "context"]), F.lit(1.0 / SYMBOLS)
        if n > 1:
            joined, low = joined.join(model.p[n - 1].select("model", F.col("gram").alias("suffix"), F.col("p").alias("low")), ["model", "suffix"]), F.col("low")
        made = materialize(joined.select("model", "gram", "context", "gamma", ((F.col("c") - F.col("d")) / F.col("total") + F.col("gamma") * low).alias("p")), "p")
        model.p[n] = made.select("model", "gram", "p")
        model.gamma[n] = made.groupBy("model", "context").agg(F.min("gamma").alias("gamma"))
    return model


def with_p(rows: DataFrame, model: Model, of: str, name: str) -> DataFrame:
    """rows (with gram and a column `of` of model names) with the probability of each n-gram's last symbol after the others.

    A seen n-gram has its own; another that of its longest seen part, weighted by the contexts above.
    """
    p: Column = F.lit(1.0 / SYMBOLS)
    for n in range(1, ORDER + 1):
        own = _part(F.col("gram"), n)
        rows = rows.withColumns({"_own": own, "_context": F.shiftrightunsigned(own, BITS)})
        rows = rows.join(model.table("p", n).select(F.col("model").alias(of), F.col("gram").alias("_own"), F.col("p").alias(f"_p{n}")), [of, "_own"], "left")
        rows = rows.join(model.table("gamma", n).select(F.col("model").alias(of), F.col("context").alias("_context"), F.col("gamma").alias(f"_g{n}")), [of, "_context"], "left")
        p = F.coalesce(f"_p{n}", F.coalesce(F.col(f"_g{n}"), F.lit(1.0)) * p)
        rows = rows.drop("_own", "_context")
    return rows.withColumn(name, p).drop(*(f"_{k}{n}" for k in "pg" for n in range(1, ORDER + 1)))


def _mixed(own: Column, all_: Column) -> Column:
    return F.log(F.lit(1.0 - POOLED) * own + F.lit(POOLED) * all_)


def with_logs(rows: DataFrame, model: Model) -> DataFrame:
    """rows (model, gram, and more) with logp, by the model and that of all languages of its half together."""
    rows = with_p(rows.withColumn("_pool", F.substring("model", 1, 1)), model, "model", "_p")
    return with_p(rows, model, "_pool", "_q").withColumn("logp", _mixed(F.col("_p"), F.col("_q"))).drop("_pool", "_p", "_q")


def _frequent(model: Model) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """By model, the commonest n-grams in order and their log-probabilities, FREQUENT in all at most: those above a count that a histogram tells."""
    counts, size = model.counts, F.floor(F.log2("c") * 8).cast("int")
    histogram = sorted(counts.groupBy(size.alias("s")).agg(F.count("*").alias("n")).collect(), reverse=True)  # some hundred rows
    total, least = 0, None
    for s, n in histogram:
        if total + n > FREQUENT:
            break
        total, least = total + n, s
    if least is None:
        return {}
    chosen = counts.where(size >= least).select("model", "gram")
    pool = model.p[ORDER].where("length(model) = 1").select(F.col("model").alias("pool"), "gram", F.col("p").alias("q"))
    own = chosen.join(model.p[ORDER], ["model", "gram"]).withColumn("pool", F.substring("model", 1, 1))
    table = own.join(pool, ["pool", "gram"]).select("model", "gram", _mixed(F.col("p"), F.col("q")).alias("logp")).toArrow()
    which = table.column("model").combine_chunks().dictionary_encode()
    code, gram, logp = which.indices.to_numpy(), table.column("gram").to_numpy().view(np.uint64), table.column("logp").to_numpy()
    order = np.lexsort((gram, code))
    cuts = np.searchsorted(code[order], np.arange(len(which.dictionary) + 1))
    return {name: (gram[order[x:y]], logp[order[x:y]]) for name, x, y in zip(which.dictionary.to_pylist(), cuts, cuts[1:], strict=False)}


def perplexities(docs: DataFrame, model: Model, id_col: str = "doc_id", text: str = "text", group: str = "lang") -> DataFrame:
    """(doc_id, lang, n_symbols, log_perplexity): the mean negative log-probability of a character; null for an empty text.

    A text is judged by the other half's model of its language, else by that of all languages, else by its own half's.
    """
    spark = docs.sparkSession
    common = spark.sparkContext.broadcast(_frequent(model))
    names = F.broadcast(model.names.agg(F.collect_set("model").alias("_names")))  # one row: a name for each half of each language
    source = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{group}`").alias("lang"), F.coalesce(F.col(f"`{group}`").cast("string"), F.lit("")).alias("_lang"), _half(text).alias("_half"), F.col(f"`{text}`").alias("text")).crossJoin(names)
    lang, half = F.col("_lang"), F.col("_half")
    other = F.when(half == "0", "1").otherwise("0")
    chosen = F.get(F.filter(F.array(F.concat(other, lang), other, F.concat(half, lang), half), lambda x: F.array_contains("_names", x)), F.lit(0))
    source = source.select("doc_id", "lang", F.coalesce(chosen, F.lit("")).alias("model"), "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        none = np.empty(0, np.uint64), np.empty(0)
        kind = pa.list_(pa.struct([("gram", pa.int64()), ("n", pa.int32())]))
        for batch in slices(batches, "text", TOGETHER):
            code, sizes = _grams(batch.column("text").to_pylist())
            owner = np.repeat(np.arange(len(sizes)), sizes)
            names = batch.column("model").to_pylist()
            sums, left_owner, left_gram = np.zeros(len(sizes)), [], []
            which = np.array([sorted(set(names)).index(x) for x in names])
            for m, name in enumerate(sorted(set(names))):
                mine = which[owner] == m
                gram, back = np.unique(code[mine], return_inverse=True)
                table, logs = common.value.get(name, none)
                at = np.minimum(np.searchsorted(table, gram), max(len(table) - 1, 0))
                hit = table[at] == gram if len(table) else np.zeros(len(gram), bool)
                value = np.where(hit, logs[at], 0.0) if len(table) else np.zeros(len(gram))
                sums += np.bincount(owner[mine], value[back], len(sizes))
                rest = ~hit[back]
                left_owner.append(owner[mine][rest])
                left_gram.append(code[mine][rest])
            o, g = np.concatenate(left_owner), np.concatenate(left_gram)
            order = np.lexsort((g, o))
            o, g = o[order], g[order]
            opens = np.flatnonzero(np.r_[True, (o[1:] != o[:-1]) | (g[1:] != g[:-1])][: len(o)])
            n = np.diff(np.r_[opens, len(o)]).astype(np.int32)
            ends = np.searchsorted(o[opens], np.arange(len(sizes) + 1))
            inner = pa.StructArray.from_arrays([pa.array(g[opens].view(np.int64)), pa.array(n)], ["gram", "n"])
            rare = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), inner).cast(kind)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "lang", "model")), pa.array(sizes), pa.array(sums), rare], ["doc_id", "lang", "model", "n_symbols", "known", "rare"])

    kinds = {f.name: f.dataType.simpleString() for f in source.schema}
    made = source.mapInArrow(run, f"doc_id {kinds['doc_id']}, lang {kinds['lang']}, model string, n_symbols long, known double, rare array<struct<gram:long,n:int>>")
    parts = materialize(made.withColumn("row", F.monotonically_increasing_id()), "scores")
    rest = parts.select("row", "model", F.explode("rare").alias("r")).select("row", "model", "r.gram", "r.n")
    if model.small:
        logs = with_logs(rest, model)
    else:
        logs = rest.join(with_logs(rest.select("model", "gram").distinct(), model), ["model", "gram"])
    sums = logs.groupBy("row").agg(F.sum(F.col("n") * F.col("logp")).alias("others"))
    total = F.col("known") + F.coalesce(F.col("others"), F.lit(0.0))
    return parts.drop("rare").join(sums, "row", "left").select("doc_id", "lang", "n_symbols", F.when(F.col("n_symbols") > 0, -total / F.col("n_symbols")).alias("log_perplexity"))


def _trusted_texts(docs: DataFrame, good: DataFrame, id_col: str, text: str, group: str) -> DataFrame:
    """(lang, text) of the documents with a trusted id.

    A bitmap of hashed ids (16 MB whatever their number) keeps most other texts out of the shuffle; the join decides.
    """
    upper = lambda c: F.shiftright(F.xxhash64(c), 32).cast("int")
    often = docs.sparkSession.sparkContext.broadcast(Bitmap.of(good.select(upper(F.col("id")).alias("upper")), "upper"))
    source = docs.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{group}`").alias("lang"), F.col(f"`{text}`").alias("text"), F.xxhash64(F.col(f"`{id_col}`")).alias("hash"))

    def some(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(often.value.holds(batch.column("hash").to_numpy().view(np.uint64))))

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in source.schema)
    # Always by shuffle: a plan that is cheap as long as the list of ids is short would not show what a long one costs.
    return source.mapInArrow(some, schema).join(good.hint("merge"), "id", "left_semi").select("lang", "text")


def classify(docs: DataFrame, trusted: DataFrame, quantile: float = 0.99, id_col: str = "doc_id", text: str = "text", group: str = "lang") -> DataFrame:
    """(doc_id, lang, n_symbols, log_perplexity, threshold, kept) of each row of docs.

    trusted: ids of texts to learn from; all of them are. The threshold of a language is the quantile of the log-perplexity of its trusted
    texts, each under models of the half that it is not in. A language without trusted texts (or null) takes the threshold of all.
    Empty and null texts are not kept. Without any trusted text there is no threshold and nothing is kept. Ids may be of any
    type and null; ids that repeat in trusted count once; repeated rows of docs are judged each; other columns are not read.
    """
    good = trusted.select(F.col(f"`{id_col}`").alias("id")).where("id is not null").distinct()
    model = train(_trusted_texts(docs, good, id_col, text, group).withColumnRenamed("text", "_text"), "_text")
    scored = materialize(perplexities(docs, model, id_col, text, group), "perplexities")
    own = materialize(scored.where("log_perplexity is not null").join(good.hint("merge"), scored["doc_id"] == good["id"], "left_semi"), "judged")
    limit = F.percentile_approx("log_perplexity", F.lit(quantile), F.lit(10_000))
    by_group = materialize(own.where("lang is not null").groupBy("lang").agg(limit.alias("own")), "thresholds")
    if by_group.count() <= MOST_BROADCAST:
        by_group = F.broadcast(by_group)
    overall = own.agg(limit.alias("overall"))
    judged = scored.join(by_group, "lang", "left").join(F.broadcast(overall))
    threshold = F.coalesce("own", "overall")
    return judged.select("doc_id", "lang", "n_symbols", "log_perplexity", threshold.alias("threshold"), F.coalesce(F.col("log_perplexity") <= threshold, F.lit(False)).alias("kept"))
