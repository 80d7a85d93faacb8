"""Each operator against a plain version, and on nulls, empty and long texts, ties, repeated rows, empty tables, clashing columns."""

import hashlib
import random
import re
import zlib

import numpy as np
from tilejoin import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from tests.conftest import SF
from tilejoin.llm import common, line_dedup, order_minhash, packing, perplexity, pieces, pii, quality_rules, queries, simhash, substrings, token_files

BPE = _tokenizer_assets.path("word_bpe_49k.json")
ODD = [(1, None), (2, ""), (3, "  \n\t "), (4, "one"), (4, "one"), (5, "a b c d e f g h " * 30), (6, "Ärger im Büro\n" * 40), (7, "x" * 5000), (None, "lost words of no one")]


def docs_of(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def texts_of(spark):
    return {r.doc_id: r.text for r in docs_of(spark).select("doc_id", "text").collect()}


def ids_of(text):
    return Tokenizer.from_file(BPE).encode(text or "", add_special_tokens=False).ids + [1]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


@pytest.mark.parametrize("name", [n for n in queries.QUERIES])
def test_an_empty_table_gives_no_rows(spark, tmp_path, name):
    for table in ("documents", "labels"):
        spark.read.parquet(f"{SF}/{table}.parquet").limit(0).write.parquet(str(tmp_path / f"{table}.parquet"))
    assert queries.QUERIES[name](spark, str(tmp_path)).collect() == []


# Fingerprints.


def test_edits_follow_descending_ids(spark):
    texts = texts_of(spark)
    order = sorted(texts, reverse=True)
    found = {r.doc_id: r for r in queries.op1_order_minhash(spark, SF).collect()}
    for i, d in enumerate(order):
        text, after = texts[d] or "", texts[order[(i + 1) % len(order)]] or ""
        n = len(text)
        edited = text[: n - n // 3] + after[: n // 3]
        assert (found[d].n_chars, found[d].edited_sha256) == (n, hashlib.sha256(edited.encode()).hexdigest())
    assert np.mean([r.near_edited for r in found.values()]) > 0.1 > np.mean([r.near_next for r in found.values()])


def _hash(value, seed=42):
    """Spark's xxhash64 of whole numbers, one after the other, as an unsigned number."""
    from xxhash import xxh64_intdigest

    for v in value if isinstance(value, list) else [value]:
        seed = xxh64_intdigest((v & (2**64 - 1)).to_bytes(8, "little"), seed)
    return seed


def plain_fingerprint(text, k=5, components=32, sampled=2):
    from xxhash import xxh64_intdigest

    words = []
    for w in re.findall(r"[^\x20\x09-\x0D]+", text or ""):
        words += list(w) if len(w) > 24 else [w]
    if not words:
        return []
    hashes = [xxh64_intdigest(w.encode(), 42) for w in words]
    seen, numbered = {}, []
    for i in range(max(1, len(words) - k + 1)):
        kmer = _hash(hashes[i : i + k])
        n = seen[kmer >> 25] = seen.get(kmer >> 25, -1) + 1
        numbered.append(_hash([kmer, n]))
    out, each = [], components // order_minhash.RINGS
    for r in range(order_minhash.RINGS):
        factor = pow(0x9E3779B97F, r, 1 << 24) | 1
        ring = sorted(((h >> 25) * factor % 2**39, i) for i, h in enumerate(numbered))
        for j in range(each):
            first = sum(h < j * 2**39 // each for h, _ in ring)
            taken = [ring[(first + t) % len(ring)] for t in range(min(sampled, len(ring)))]
            out.append(_hash([h for h, _ in sorted(taken, key=lambda x: x[::-1])]) & 0xFFFFFFFF)
    return out


def test_fingerprints_against_plain_ones(spark, documents):
    from tests.llm.conftest import long_text

    texts = texts_of(spark)
    order = sorted(texts, reverse=True)
    found = {r.doc_id: r for r in queries.op1_order_minhash(spark, SF).collect()}
    plain = {d: plain_fingerprint(texts[d]) for d in order}
    like = lambda a, b: sum(x == y for x, y in zip(a, b, strict=False)) / max(len(a), len(b)) if a or b else 1.0
    shown = lambda fp: "".join(f"{x:08x}" for x in fp)
    for i, d in enumerate(order):
        after = order[(i + 1) % len(order)]
        n = len(texts[d] or "")
        edited = plain_fingerprint((texts[d] or "")[: n - n // 3] + (texts[after] or "")[: n // 3])
        assert (found[d].fingerprint, found[d].edited_fingerprint) == (shown(plain[d]), shown(edited))
        assert found[d].near_edited == pytest.approx(like(plain[d], edited)) and found[d].near_next == pytest.approx(like(plain[d], plain[after]))
    odd = [(i, t) for i, (_, t) in enumerate(ODD)] + [(50, "a b a b a b a b a b"), (51, long_text(40_000)), (52, "漢字" * 30 + " und so weiter")]
    for r in documents(odd).select("doc_id", order_minhash.fingerprint(F.col("text")).alias("f")).collect():
        assert r.f == plain_fingerprint(dict(odd)[r.doc_id])


def test_short_texts_and_texts_without_blanks(spark, documents):
    rng = random.Random(2)
    rows = [(n, " ".join(f"w{rng.randrange(10**6)}" for _ in range(n))) for n in (12, 20, 50)]
    han = "".join(chr(0x4E00 + rng.randrange(3000)) for _ in range(160))
    rows += [(100, han), (101, han[:70] + "新" + han[70:]), (102, han[80:] + han[:80])]
    fp = {r.doc_id: r.f for r in documents(rows).select("doc_id", order_minhash.fingerprint(F.col("text")).alias("f")).collect()}
    assert len(set(fp[12])) > 20 and len(set(fp[20])) > 28 and len(set(fp[50])) > 30
    like = lambda a, b: sum(x == y for x, y in zip(fp[a], fp[b], strict=True)) / 32
    assert like(100, 101) > 0.8 > like(100, 102)


@pytest.mark.parametrize("make", [lambda d: order_minhash.edits(d), lambda d: token_files.write_tokens(d, "/nowhere", BPE), lambda d: substrings.remove_repeats(d)])
def test_ids_that_are_no_whole_numbers_are_refused(documents, make):
    with pytest.raises(ValueError, match="doc_id must hold whole numbers"):
        make(documents([("a", "x")], "doc_id string, text string"))


def test_clashing_columns_are_left_out(spark, documents):
    clash = documents([(1, "a b c d e f g", 5, 6), (2, "h i j k l m n", 7, 8)], "doc_id long, text string, _next int, _range int")
    assert order_minhash.edits(clash).count() == 2


def test_ranges_do_not_matter(spark, monkeypatch):
    whole = sorted(queries.op1_order_minhash(spark, SF).collect())
    monkeypatch.setattr(order_minhash, "RANGE_ROWS", 7)
    assert sorted(queries.op1_order_minhash(spark, SF).collect()) == whole


def test_fingerprints_feel_order_and_repeats(spark, documents):
    words = [f"w{i}" for i in range(400)]
    swapped = words[200:] + words[:200]
    rows = [(0, " ".join(words)), (1, " ".join(words)), (2, " ".join(swapped)), (3, " ".join(words[:390] + ["new"] * 10)), (4, " ".join(words * 2)), (5, "w0 w1"), (6, "w0  w1")]
    fp = {r.doc_id: r.f for r in documents(rows).select("doc_id", order_minhash.fingerprint(F.col("text"), k=3, components=64).alias("f")).collect()}
    like = lambda a, b: sum(x == y for x, y in zip(fp[a], fp[b], strict=True)) / 64
    assert fp[0] == fp[1] and fp[5] == fp[6] and len(fp[5]) == 64
    assert like(0, 3) > 0.8 and like(0, 2) < 1 and like(0, 4) < 0.9


def test_odd_texts_have_fingerprints(spark, documents):
    made = order_minhash.edits(documents(ODD)).collect()
    assert len(made) == len(ODD)
    assert {len(r.fp) for r in made if r.doc_id in (1, 2, 3)} == {0}
    assert len({tuple(r.fp) for r in made if r.doc_id == 4}) == 1
    assert order_minhash.edits(documents([(1, "a b c d e f")])).first().edited == "a b c d a b"


# Tokens.


def test_token_files_round_trip(spark, tmp_path, documents):
    path = str(tmp_path / "t")
    rows = ODD
    token_files.write_tokens(documents(rows), path, BPE)
    start = 0
    for r in sorted(token_files.checksums(token_files.read_tokens(spark, path)).collect(), key=lambda r: -1 if r.doc_id is None else r.doc_id):
        ids = ids_of(dict(rows)[r.doc_id])
        assert (r.start, r.n_tokens, r.ids_crc32) == (start, len(ids), crc(ids))
        start += len(ids)
    assert token_files.lookup(spark, path, [5]).first().ids == ids_of(dict(rows)[5])


def test_token_files_of_several_files_a_task(spark, tmp_path, documents):
    path, rows = str(tmp_path / "t"), [*ODD, *((i, f"text number {i} " * (i % 7)) for i in range(20, 60))]
    spark.conf.set("spark.sql.files.maxRecordsPerFile", 3)
    try:
        token_files.write_tokens(documents([(*r, 1) for r in rows], "doc_id long, text string, before int"), path, BPE)
    finally:
        spark.conf.unset("spark.sql.files.maxRecordsPerFile")
    made = sorted(token_files.checksums(token_files.read_tokens(spark, path)).collect(), key=lambda r: r.start)
    assert [r.doc_id for r in made] == sorted((d for d, _ in rows), key=lambda d: -1 if d is None else d)
    start = 0
    for r in made:
        assert r.start == start and any(d == r.doc_id and crc(ids_of(t)) == r.ids_crc32 for d, t in rows)
        start += r.n_tokens


def test_token_query_against_the_library(spark):
    whole, start, texts = Tokenizer.from_file(BPE), 0, texts_of(spark)
    made = {r.doc_id: r for r in queries.op2_token_files(spark, SF).collect()}
    assert set(made) == set(texts)
    for d in sorted(texts):
        ids = whole.encode(texts[d] or "", add_special_tokens=False).ids + [1]
        assert (made[d].start, made[d].n_tokens, made[d].ids_crc32) == (start, len(ids), crc(ids))
        start += len(ids)


def test_lookups_skip_row_groups(spark, tmp_path, documents):
    path = str(tmp_path / "t")
    rows = documents([(2 * i, f"text {i}") for i in range(8000)]).repartition(1)
    token_files.write_tokens(rows, path, BPE, index_rows=1000)

    def read(ids):
        found = token_files.lookup(spark, path, ids)
        n = len(found.collect())
        leaf = found._jdf.queryExecution().executedPlan().collectLeaves().head()
        return n, leaf.metrics().get("numOutputRows").get().value()

    n, scanned = read([8000])
    assert n == 1 and 0 < scanned <= 2000  # of 8,000 rows, by the row index
    assert read([8001]) == (0, 0)  # by the Bloom filter: the id lies between others


def test_packing_query_is_whole_and_tight(spark):
    whole, texts = Tokenizer.from_file(BPE), texts_of(spark)
    made = queries.op8_best_fit_packing(spark, SF).collect()
    pieces_of, by_sequence = {}, {}
    for r in made:
        pieces_of.setdefault(r.doc_id, []).append((r.piece, r.start, r.length, r.ids_crc32))
        by_sequence.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for d, t in texts.items():
        ids = whole.encode(t or "", add_special_tokens=False).ids + [1]
        assert sorted(pieces_of.pop(d)) == [(k, at, len(ids[at : at + 4096]), crc(ids[at : at + 4096])) for k, at in enumerate(range(0, len(ids), 4096))]
    assert not pieces_of
    for places in by_sequence.values():
        ends = np.cumsum([n for _, n in sorted(places)])
        assert [o for o, _ in sorted(places)] == [0, *ends[:-1]] and ends[-1] <= 4096
    least = -(-sum(r.length for r in made) // 4096)
    assert len(by_sequence) <= 1.02 * least + 8


def test_few_open_bins_close_and_waste_little():
    rng = random.Random(5)
    lengths, bins = [min(4096, int(rng.expovariate(1 / 900)) + 1) for _ in range(20_000)], packing.OpenBins(4096, 64)
    most = 0
    for n in lengths:
        bins.put(n)
        most = max(most, bins.open)
    assert most <= 64 and bins.next <= 1.01 * sum(lengths) / 4096 + 64
    assert packing.pack_documents.__defaults__[2] * 100 <= packing.pack_documents.__defaults__[3]  # open bins of a group's pieces


def test_packing_is_gapless_and_whole(spark, documents):
    rows = [*ODD, (8, "the cat " * 3000)]
    made = packing.pack_documents(documents(rows), BPE, capacity=64, open_bins=4, group_pieces=50).collect()
    by_sequence = {}
    for r in made:
        by_sequence.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for places in by_sequence.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 64
    ids = ids_of(dict(rows)[8])
    own = sorted((r.piece, r.start, r.length, r.ids_crc32) for r in made if r.doc_id == 8)
    assert own == [(k, at, len(ids[at : at + 64]), crc(ids[at : at + 64])) for k, at in enumerate(range(0, len(ids), 64))]
    assert sum(r.length for r in made) == sum(len(ids_of(t)) for _, t in rows)


def test_best_fit_and_the_closing_of_the_fullest():
    assert packing.pack([6, 5, 4, 5], 10, 8) == [(0, 0), (1, 0), (0, 6), (1, 5)]
    bins = packing.OpenBins(10, 2)
    assert [bins.put(n)[0] for n in (7, 6, 5, 3)] == [0, 1, 2, 1]  # bin 0 closed for bin 2
    rng = random.Random(3)
    lengths = sorted((rng.randrange(1, 400) for _ in range(3000)), reverse=True)
    used = 1 + max(b for b, _ in packing.pack(lengths, 1000, 3000))
    assert used <= 1.01 * sum(lengths) / 1000 + 1


# Words and their pieces.


def test_pieces_are_the_librarys(spark, documents):
    from sentencepiece import SentencePieceProcessor

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    library = SentencePieceProcessor(model_file=path)
    rows = [r for r in ODD if r[0] is not None] + [(9, "日本 🙂  x\n\ny \n z"), (10, " lead"), (11, "trail "), (12, "▁x\x00y"), (13, "\nx, y. z!")]
    table = pieces.encode(documents(rows), path, table_words=40, back=True)
    for r in table.collect():
        text = next(t for d, t in rows if d == r.doc_id) or ""
        assert r.ids == library.encode(text) and r.text == text.replace("▁", " ")
    assert sorted(pieces.decode(table.drop("text"), path).collect(), key=str) == sorted(table.select("doc_id", "text").collect(), key=str)


@pytest.mark.parametrize("kind", ["bpe", "unigram"])
def test_folds_on_the_lattice(spark, kind):
    import dataclasses

    model = pieces.PieceModel.load(_tokenizer_assets.path("piece_bpe_32k.model"))
    model = dataclasses.replace(model, kind=kind, pieces={p: v for p, v in model.pieces.items() if v[1] > -1e6})
    words = ["▁the", "▁thereating", "▁日本é", "a", "▁", "▁international,", "zzzz", "\n", "🙂x"]
    made = pieces.encode_words(spark.createDataFrame([(w,) for w in words], "word string"), model).collect()
    assert {r.word: r.ids for r in made} == {w: model.fold(w) for w in words}
    long = "".join(random.Random(1).choice("thereating") for _ in range(40))
    if kind == "bpe":
        assert pieces.PieceModel.fold(model, "▁" + long) == _merges("▁" + long, model)


def _merges(word, model):
    parts = list(word)
    while True:
        found = [(-model.pieces[a + b][1], i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False)) if a + b in model.pieces]
        if not found:
            return [model.pieces[p][0] if p in model.pieces else model.of_character(p)[0] for p in parts]
        i = min(found)[1]
        parts[i : i + 2] = [parts[i] + parts[i + 1]]


# Personal data.


def test_permutations():
    cipher = pii.Feistel(b"k")
    for size in (1, 2, 3, 10, 97, 365):
        out = [cipher.permute(b"t", v, size) for v in range(size)]
        assert sorted(out) == list(range(size))
        assert [cipher.restore(b"t", v, size) for v in out] == list(range(size))
    assert cipher.symbols(b"x", cipher.symbols(b"x", "a1b22", "0123456789"), "0123456789", back=True) == "a1b22"


@pytest.mark.parametrize(
    ("text", "kind", "shape"),
    [
        ("4111 1111 1111 1111", "card", r"\d{4} \d{4} \d{4} \d{4}"),
        ("2123465659789241", "card", r"\d{16}"),
        ("+1 (743) 555-3824", "phone", r"\+1 \(\d{3}\) \d{3}-\d{4}"),
        ("217.94.102.185", "ip4", r"(\d{1,3}\.){3}\d{1,3}"),
        ("31/12/1999", "date", r"\d\d/\d\d/\d{4}"),
        ("2024-02-29", "date", r"\d{4}-\d\d-\d\d"),
        ("DE89 3704 0044 0532 0130 00", "iban", r"DE\d\d( \d{4}){4} \d\d"),
        ("078-05-1120", "social", r"\d{3}-\d\d-\d{4}"),
        ("jo.doe7@mail5.example.com", "email", r"[a-z]{2}\.[a-z]{3}\d@[a-z]{4}\d\.[a-z]{7}\.com"),
        ("password=b7db7aa4a5fcc78305", "password", r"password=[0-9a-f]{18}"),
        ("2321bac4d15ec8f90433955bf9d3cf61da5bdd12", "secret", r"[0-9a-f]{40}"),
    ],
)
def test_pseudonyms_keep_the_format(text, kind, shape):
    cipher = pii.Feistel(b"key")
    made, counts = pii.pseudonymise(f"see {text}, ok", cipher)
    assert counts == {kind: 1} and made != f"see {text}, ok"
    assert re.fullmatch(f"see {shape}, ok", made)
    assert pii.pseudonymise(f"again {text}", cipher)[0].endswith(made[4:-4])
    assert pii.pseudonymise(text, pii.Feistel(b"other"))[0] != made[4:-4]


@pytest.mark.parametrize(
    "value",
    ["10.0.0.1", "8.8.8.8", "password=hunter2x", "AIza" + "aBcDeFgHiJ" * 3, "AKIA" + "ABCDEFGH" * 2, "ghp_" + "abCdE" * 4, "sk-" + "abcde" * 4, "xoxb-abcdefghij", "a1b2c3d4e5f6" * 3, "JOHN.DOE@ACME.COM", "ab@cd.org", "GB82WEST12345698765432"],
)
def test_a_value_alone_in_its_text_is_replaced_as_anywhere(value):
    cipher = pii.Feistel(b"key")
    alone, counts = pii.pseudonymise(f"see {value} ok", cipher)
    beside, _ = pii.pseudonymise(f"see {value} ok, in 1999 @ home", cipher)
    assert sum(counts.values()) == 1 and value not in alone
    assert beside == f"{alone}, in 1999 @ home"


def test_addresses_are_linked_whatever_their_case():
    cipher = pii.Feistel(b"key")
    lower, mixed, upper = (pii.pseudonymise(a, cipher)[0] for a in ("john.doe7@acme.com", "John.Doe7@Acme.com", "JOHN.DOE7@ACME.COM"))
    assert lower == mixed.lower() == upper.lower() and not {"john", "doe", "acme"} & set(re.split("[.@7]", lower))
    assert mixed[0].isupper() and mixed[1:4].islower() and upper.isupper()


def test_check_digits_and_clean_texts():
    cipher = pii.Feistel(b"key")
    card = "".join(c for c in pii.pseudonymise("4111111111111111", cipher)[0])
    assert pii.luhn_digit(card[:-1]) == card[-1]
    plain = pii.pseudonymise("2123465659789241", cipher)[0]
    assert pii.luhn_digit(plain[:-1]) != plain[-1]
    iban = pii.pseudonymise("DE89370400440532013000", cipher)[0]
    assert pii.iban_digits("DE", iban[4:]) == iban[2:4]
    for text in ("in 1999 and 2000, 12345 people", "version 1.2.3", "2024-13-45", "999.1.1.1", "", None):
        assert pii.pseudonymise(text, cipher)[0] == text


@pytest.mark.parametrize(("text", "shape"), [("1/2/2024", r"[1-9]/[1-9]/\d{4}"), ("3.4.1999", r"[1-9]\.[1-9]\.\d{4}"), ("2024-1-5", r"\d{4}-[1-9]-[1-9]"), ("12/2/2024", r"[1-3]\d/[1-9]/\d{4}"), ("05/2/2024", r"0[1-9]/[1-9]/\d{4}"), ("12/25/2024", r"\d\d/[1-3]\d/\d{4}")])
def test_dates_keep_their_widths(text, shape):
    cipher = pii.Feistel(b"key")
    made = pii.pseudonymise(text, cipher)[0]
    assert made != text and re.fullmatch(shape, made) and pii.restored(made, [(0, len(made), "date")], cipher) == text


def test_dates_of_one_form_are_permuted():
    cipher = pii.Feistel(b"key")
    every = [f"{d}/{m}/{y}" for y in range(1900, 2100, 7) for m in range(1, 10) for d in range(1, 10)]
    made = [pii.pseudonymise(x, cipher)[0] for x in every]
    assert len(set(made)) == len(every) and all(re.fullmatch(r"[1-9]/[1-9]/\d{4}", x) for x in made)


def test_the_key_restores_the_whole_table(spark):
    cipher, n = pii.Feistel(queries.PII_KEY), 0
    made = {r.doc_id: r for r in queries.op3_pseudonyms(spark, SF).collect()}
    for d, text in texts_of(spark).items():
        found, spans, shift = pii.found_in(text, cipher), [], 0
        for a, b, new, kind in found:
            spans.append((a + shift, a + shift + len(new), kind))
            assert made[d].text[spans[-1][0] : spans[-1][1]] == new != text[a:b]
            shift += len(new) - (b - a)
        n += len(found)
        assert sum(made[d].pii_counts.values()) == len(found)
        assert pii.restored(made[d].text, spans, cipher) == text if text else made[d].text == text
    assert n > 0


def test_overlapping_kinds_and_long_texts(documents):
    cipher = pii.Feistel(b"key")
    made, counts = pii.pseudonymise("password=jo7@example.com", cipher)
    assert counts == {"email": 1} and made.startswith("password=") and made.endswith(".com")
    long = "plain words " * 200_000 + "jo@example.com"
    row = pii.pseudonyms(documents([(1, long), (1, long), (None, "10.0.0.1"), (2, "")]), b"key").collect()
    assert row[0] == row[1] and row[0].text.startswith(long[:-14]) and row[0].pii_counts == {"email": 1}
    assert row[2].pii_counts == {"ip4": 1} and row[3].text == ""


def test_pseudonyms_of_a_table(spark, documents):
    rows = [(1, None, 7), (2, "card 4111111111111111", 8), (2, "card 4111111111111111", 8)]
    made = pii.pseudonyms(documents(rows, "doc_id long, text string, pii_counts int"), b"k").collect()
    assert len(made) == 3 and made[0].text is None and made[1] == made[2] and made[1].pii_counts == {"card": 1}


# Quality.


def plain_models(texts):
    """{model: p(gram)} of modified Kneser-Ney by definition, for (language, text) pairs; gram: ORDER symbols."""
    from collections import Counter, defaultdict

    from xxhash import xxh64_intdigest

    order, size = perplexity.ORDER, perplexity.SYMBOLS

    def symbols(text):
        return [0x30 if "0" <= c <= "9" else size - 1 if c == "\x00" else ord(c) if ord(c) < perplexity.PLAIN else perplexity.PLAIN + ord(c) % (size - perplexity.PLAIN - 1) for c in text]

    whole = defaultdict(Counter)
    for lang, text in texts:
        half = str(xxh64_intdigest((text or "").encode(), 42) & 1) if text is not None else "0"
        padded = [0] * (order - 1) + symbols(text or "")
        for i in range(len(padded) - order + 1):
            for model in {half, half + (lang or "")}:
                whole[model][tuple(padded[i : i + order])] += 1

    def probability(counts):
        by_order = {order: counts}
        for n in range(order - 1, 0, -1):
            by_order[n] = Counter(g[1:] for g in by_order[n + 1])
        discounts, totals = {}, {}
        for n, own in by_order.items():
            of = Counter(own.values())
            y = of[1] / (of[1] + 2 * of[2]) if of[1] else 0.0
            discounts[n] = [min(max(k - (k + 1) * y * of[k + 1] / of[k], 0.0), k) if of[k] else 0.5 for k in (1, 2, 3)]
            totals[n] = defaultdict(list)
            for g, c in own.items():
                totals[n][g[:-1]].append(c)

        def p(gram):
            if not gram:
                return 1 / size
            n, seen = len(gram), totals[len(gram)].get(gram[:-1])
            if not seen:
                return p(gram[1:])
            d = discounts[n]
            mass = sum(d[min(c, 3) - 1] for c in seen) / sum(seen)
            c = by_order[n].get(gram, 0)
            return (c - d[min(c, 3) - 1] if c else 0.0) / sum(seen) + mass * p(gram[1:])

        return p

    return {model: probability(counts) for model, counts in whole.items()}, symbols


@pytest.mark.parametrize("small", [True, False])
def test_perplexity_against_the_definition(spark, documents, monkeypatch, small):
    from math import log

    if not small:  # the ways for tables that are not broadcast, and no n-gram summed where the text is read
        monkeypatch.setattr(perplexity, "MOST_BROADCAST", 2)
        monkeypatch.setattr(perplexity, "FREQUENT", 0)
    rng = random.Random(8)
    sound = ["the ", "cat ", "sat. ", "dog ", "on ", "12 ", "mat\n"]
    rows = [(i, "".join(rng.choice(sound) for _ in range(rng.randrange(1, 30))), "en") for i in range(12)]
    rows += [(20 + i, "".join(rng.choice(["日本", "語", "は ", "🙂", "\x00"]) for _ in range(9)), "ja") for i in range(6)] + [(30, None, "en"), (31, "", "en"), (32, "no language", None)]
    model = perplexity.train(documents(rows, "doc_id long, text string, lang string"))
    plain, symbols = plain_models([(lang, t) for _, t, lang in rows])
    judged = [(100 + i, t, lang) for i, (t, lang) in enumerate([("the dog sat", "en"), ("cat 77 日本", "ja"), ("ça va", "fr"), ("x", None), ("", "en"), (None, "en"), *((t, lang) for _, t, lang in rows[:4])])]
    found = {r.doc_id: r for r in perplexity.perplexities(documents(judged, "doc_id long, text string, lang string"), model).collect()}
    from xxhash import xxh64_intdigest

    for d, t, lang in judged:
        if not t:
            assert (found[d].n_symbols, found[d].log_perplexity) == (0, None)
            continue
        own = str(xxh64_intdigest(t.encode(), 42) & 1)
        other = "10"[int(own)]
        name = next(x for x in (other + (lang or ""), other, own + (lang or ""), own) if x in plain)
        padded = [0] * (perplexity.ORDER - 1) + symbols(t)
        grams = [tuple(padded[i : i + perplexity.ORDER]) for i in range(len(t))]
        want = -sum(log(0.9 * plain[name](g) + 0.1 * plain[name[0]](g)) for g in grams) / len(t)
        assert found[d].log_perplexity == pytest.approx(want, abs=1e-9)


def test_probabilities_add_up(spark, documents):
    model = perplexity.train(documents([(i, t, "en") for i, t in enumerate(["the cat sat", "the dog sat on the mat", "a cat and a dog"])], "doc_id long, text string, lang string"))
    names = [r.model for r in model.names.collect()]
    for context in ("the", "xyz", "\x00\x00t"):
        high = sum(ord(c) << (16 * (3 - k)) for k, c in enumerate(context))
        grams = spark.range(perplexity.SYMBOLS).select(F.lit(names[0]).alias("model"), (F.lit(high) + F.col("id")).alias("gram"))
        assert perplexity.with_logs(grams, model).agg(F.sum(F.exp("logp"))).first()[0] == pytest.approx(1.0, abs=1e-9)


def test_odd_rows_are_judged(spark, documents):
    rows = [(i, t, "en", 1.0) for i, t in enumerate(["the cat sat", "the dog sat on the mat", "a cat and a dog", None, ""])]
    rows += [(1, "the dog sat on the mat", "en", 2.0), (9, "$$%% &&& ### @@ ||| $$$ %%%", None, 3.0), (None, "the cat sat", "en", 4.0), (10, "the cat " * 20_000, "en", 5.0)]
    made = perplexity.classify(documents(rows, "doc_id long, text string, lang string, threshold double"), documents([(0, ""), (1, ""), (1, ""), (2, ""), (None, "")])).collect()
    kept = {r.doc_id: r.kept for r in made}
    assert len(made) == len(rows) and kept[0] and kept[1] and kept[2] and not kept[3] and not kept[4] and not kept[9]
    assert not any(r.kept for r in perplexity.classify(documents(rows, "doc_id long, text string, lang string, threshold double"), documents([], "doc_id long")).collect())


def test_perplexity_on_held_out_labels(spark):
    # The larger table: a sixth of this one's labels would be some sixteen texts in four languages.
    folder = SF.replace("0.001", "0.01")
    docs, labels = (spark.read.parquet(f"{folder}/{t}.parquet") for t in ("documents", "labels"))
    trusted = labels.where("quality = 1 and doc_id % 2 = 0")
    kept = {r.doc_id: r.kept for r in perplexity.classify(docs, trusted).collect()}
    held = labels.where("doc_id % 2 = 1").collect()
    assert np.mean([kept[r.doc_id] for r in held if r.quality == 1]) > 0.9


def test_perplexity_rejects_held_out_bad_texts(spark):
    folder = SF.replace("0.001", "0.1")
    docs, labels = (spark.read.parquet(f"{folder}/{t}.parquet") for t in ("documents", "labels"))
    held = labels.where("doc_id % 2 = 1")
    judged = perplexity.classify(docs, labels.where("quality = 1 and doc_id % 2 = 0")).join(held, "doc_id")
    share = {r.quality: r.share for r in judged.groupBy("quality").agg(F.avg(F.col("kept").cast("int")).alias("share")).collect()}
    assert share[1] > 0.97 and share[0] < 0.12, share


def plain_quality(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    seen, repeat = {}, set()
    for i in range(len(words) - 7):
        seen.setdefault(tuple(words[i : i + 8]), []).append(i)
    for at in seen.values():
        if len(at) > 1:
            repeat.update(i + k for i in at for k in range(8))
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(words), sum(map(len, words)), sum((text or "").count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(repeat)


def test_quality_rules_against_plain_counts(spark, documents):
    rows = ODD + [(i + 20, t) for i, t in texts_of(spark).items()] + [(10, "a\x1cb c\x85d e\xa0f " * 9)]
    made = quality_rules.judge(quality_rules.measure(documents([(*r, "x") for r in rows], "doc_id long, text string, n_words string"))).collect()
    assert len(made) == len(rows)
    texts = dict(rows)
    for r in made:
        n, *rest = plain_quality(texts[r.doc_id])
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (n, *rest)
        assert r.base_failed == (n < 20 or 100 * rest[-1] > 30 * n)
        assert not (r.base_failed and r.kept)
    assert quality_rules.keep_good(documents(rows)).columns == ["doc_id", "text"]


# Near copies.


def plain_components(prints, distance=3):
    n = len(prints)
    near = np.bitwise_count(prints[:, None] ^ prints[None, :]) <= distance
    comp = np.arange(n)
    while True:
        new = np.array([comp[near[i]].min() for i in range(n)])
        if (new == comp).all():
            return comp
        comp = new


def test_simhash_components(spark):
    from xxhash import xxh64_intdigest

    texts = texts_of(spark)
    order = sorted(texts)

    def print_of(text):
        words = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
        if not words:
            return 0
        hashes = [xxh64_intdigest(" ".join(words[i : i + 3]).encode(), 42) for i in range(max(1, len(words) - 2))]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))

    prints = np.array([print_of(texts[d]) for d in order], np.uint64)
    comp = plain_components(prints)
    found = {r.doc_id: (r.fingerprint, r.component_id) for r in queries.op6_simhash(spark, SF).collect()}
    assert found == {d: (f"{int(prints[i]):016x}", order[comp[i]]) for i, d in enumerate(order)}


def test_dense_blocks_are_cut_again(spark):
    rng = np.random.default_rng(1)
    base, ball = int(rng.integers(0, 2**63)), set()
    while len(ball) < 500:
        x = base
        for b in rng.integers(0, 64, rng.integers(0, 5)):
            x ^= 1 << int(b)
        ball.add(x if x < 2**63 else x - 2**64)
    ball = sorted(ball | {int(x) for x in rng.integers(-(2**63), 2**63 - 1, 300)})
    found = simhash.links(spark.createDataFrame([(x,) for x in ball], "fp long"), 3, bucket=32)
    comp = plain_components(np.array(ball, np.int64).view(np.uint64))
    joined = {r.node: r.component for r in simhash.connected_components(found, "a", "b").collect()}
    assert [joined.get(x, x) for x in ball] == [ball[c] for c in comp]


def test_wordless_and_null(spark, documents):
    made = {(r.doc_id, r.fp, r.component_id) for r in simhash.near_duplicates(documents(ODD)).collect()}
    assert {(1, 0, 1), (2, 0, 1), (3, 0, 1)} <= made
    assert len([r for r in made if r[0] is None]) == 1


def test_one_of_each_near_copy_stays(spark, documents):
    rng = random.Random(4)
    vocabulary = [f"word{i}" for i in range(3000)]
    rows, groups = [], {}
    for g in range(25):
        n = rng.choice([80, 300, 1200])
        words = [rng.choice(vocabulary) for _ in range(n)]
        for c in range(4):
            copy = list(words)
            for _ in range(0 if c == 0 else max(1, n // 100)):
                copy[rng.randrange(n)] = "changed"
            rows.append((len(rows), " ".join(copy), "x"))
            groups.setdefault(g, []).append(len(rows) - 1)
    rows += [(rows[0][0], rows[0][1], "x"), (None, "nobody", "x"), (900, None, "x"), (901, "", "x")]
    shuffled = rows[:]
    rng.shuffle(shuffled)
    kept = [r.doc_id for r in simhash.keep_one_of_each(documents(shuffled, "doc_id long, text string, _c1 string")).collect()]
    assert sorted(x for x in kept if x is not None) == [min(g) for g in groups.values()] + [900]
    assert kept.count(None) == 1


def test_components_of_long_chains(spark):
    edges = [(i, i + 1) for i in range(120)] + [(500, 300), (300, 400), (7, 7), (None, 3)]
    made = {r.node: r.component for r in simhash.connected_components(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert made == {**{i: 0 for i in range(121)}, 300: 300, 400: 300, 500: 300}
    assert simhash.connected_components(spark.createDataFrame([], "a long, b long"), "a", "b").collect() == []


# Lines and substrings.


def test_line_chunks_against_sql(spark):
    import duckdb

    db = duckdb.connect()
    db.sql(f"create view documents as select * from '{SF}/documents.parquet'")
    want = db.sql(f"select doc_id, text, n_lines, n_removed_lines from ({line_dedup.ORACLE})").fetchall()
    assert sorted(map(tuple, queries.op7_line_dedup(spark, SF).collect())) == sorted(want)


def test_passages_of_lines_go_once(spark, documents):
    passage = "\n".join(f"shared line number {i} of the passage" for i in range(40))
    rows = [(d, f"own start {d}\n" * (d % 3) + passage + f"\nown end {d}", "x") for d in range(6)] + [(7, None, "x"), (8, "", "x"), (None, passage, "x"), (0, passage.upper(), "x")]
    made = line_dedup.remove_repeated_chunks(documents(rows, "doc_id long, text string, n_lines string")).collect()
    assert len(made) == len(rows) and made[0].n_lines in (0, 1, 40, 41, 42, 43)
    lost = {(r.doc_id, r.text is None or r.text.isupper()): r.n_removed_lines for r in made}
    assert lost[None, False] == 0 and lost[0, True] == 0 and lost[7, True] == 0
    assert all(lost[d, False] >= 25 for d in range(1, 6))
    assert next(r.text for r in made if r.doc_id == 7) is None


def plain_passages(rows):
    """Lines left of each text, where no two lines that are not blank stand in a row as they do earlier."""
    seen, out = set(), {}
    for d, text in sorted(rows):
        lines = text.split("\n")
        solid = [i for i, x in enumerate(lines) if x.strip(" \n\t\r")]
        gone = set()
        for a, b in zip(solid, solid[1:], strict=False):
            body = "\n".join(lines[a : b + 1])
            if body in seen:
                gone.update(range(a, b + 1))
            seen.add(body)
        out[d] = ("\n".join(x for i, x in enumerate(lines) if i not in gone), len(gone))
    return out


def test_passages_of_two_to_eight_lines_are_all_found(spark, documents):
    rng = random.Random(3)
    passages = [[f"passage {k} line {i}{rng.choice(['', ' and more'])}" + "\n" * (i % 3 == 2) for i in range(k)] for k in range(2, 9) for _ in range(6)]
    rows = [(i, "\n".join(p)) for i, p in enumerate(passages)]
    rows += [(100 + i, "\n".join([f"own {i} {j}" for j in range(rng.randrange(4))] + p + [f"end {i}"])) for i, p in enumerate(passages)]
    rows += [(300, "a b\nc d\na b\nc d\na b"), (301, "\n\n \n"), (302, ""), (303, "a b\n\nc d"), (304, "c d")]
    made = {r.doc_id: (r.text, r.n_removed_lines) for r in line_dedup.remove_repeated_passages(documents(rows)).collect()}
    assert made == plain_passages(rows)
    assert all("passage" not in made[100 + i][0] for i in range(len(passages)))


def test_passages_of_the_sample(spark):
    made = {r.doc_id: (r.text, r.n_removed_lines) for r in line_dedup.remove_repeated_passages(docs_of(spark)).collect()}
    assert made == plain_passages([(d, t) for d, t in texts_of(spark).items()])


def test_the_pipeline_leaves_no_repeated_passage(spark, documents):
    import corpus_pipeline

    rows = [(i, f"own {i}\nshared one\nshared two\nend {i}", "en", "web", 9) for i in range(3)] + [(3, "shared one\nshared two", "en", "web", 9)]
    made = corpus_pipeline.lines(spark, documents(rows, "doc_id long, text string, lang string, source string, n_chars long"), SF)
    assert {r.doc_id: r.text for r in made.collect()} == {0: rows[0][1], 1: "own 1\nend 1", 2: "own 2\nend 2"}


def test_odd_rows_have_no_passages(spark, documents):
    rows = [(None, "a\nb", "x"), (5, "a\nb\nc", "x"), (5, "c\na\nb", "x"), (6, None, "x")]
    made = line_dedup.remove_repeated_passages(documents(rows, "doc_id long, text string, n_lines string")).collect()
    assert sorted((str(r.doc_id), r.text, r.n_lines, r.n_removed_lines) for r in made if r.text is not None) == [("5", "c", 3, 2), ("5", "c", 3, 2), ("None", "a\nb", 2, 0)]
    assert [(r.doc_id, r.n_lines) for r in made if r.text is None] == [(6, 0)]


def plain_removed(rows, length):
    seen, out = set(), {}
    for d, text in sorted(rows):
        data, cover = (text or "").encode(), None
        cover = np.zeros(len(data) + 1, int)
        for i in range(len(data) - length + 1):
            w = data[i : i + length]
            if w in seen:
                cover[i] += 1
                cover[i + length] -= 1
            seen.add(w)
        gone = np.cumsum(cover)[:-1] > 0
        spans = int((gone & ~np.r_[False, gone[:-1]]).sum()) if len(data) else 0
        out[d] = (len(data), int(gone.sum()), spans, bytes(np.frombuffer(data, np.uint8)[~gone]) if data else b"")
    return out


@pytest.mark.parametrize(("gram", "bucket"), [(8, 4096), (10, 2), (15, 3), (20, 4096)])
def test_substrings_against_every_window(spark, documents, gram, bucket):
    rng = random.Random(gram)
    base = ["".join(rng.choice("abé") for _ in range(200)) for _ in range(3)]
    rows = []
    for d in range(30):
        parts = [rng.choice([rng.choice(base)[rng.randrange(100) :][: rng.randrange(200)], "".join(rng.choice("abcdefgh ") for _ in range(30)), "a" * rng.randrange(90)]) for _ in range(rng.randrange(6))]
        rows.append((d * 3 - 10, "".join(parts) if d % 7 else None))
    made = substrings.remove_repeats(documents(rows), 20, gram, bucket).collect()
    got = {r.doc_id: (r.n_bytes, sum(s.stop - s.start for s in r.spans), len(r.spans), bytes(r.kept)) for r in made}
    assert got == plain_removed(rows, 20)


def test_substrings_of_given_documents(spark):
    texts = texts_of(spark)
    want = {d: (*x[:3], hashlib.sha256(x[3]).hexdigest()) for d, x in plain_removed(list(texts.items()), 100).items()}
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in queries.op9_suffix_array_dedup(spark, SF).collect()} == want


def test_substrings_of_odd_rows(spark, documents):
    made = substrings.remove_repeats(documents(ODD), 20, 10).collect()
    assert len(made) == len(ODD)
    assert [bytes(r.kept) for r in made if r.doc_id is None] == [b"lost words of no one"]
    assert {bytes(r.kept) for r in made if r.doc_id == 4} == {b"one"}


def test_scratch_is_the_shared_folder(spark):
    assert common.scratch_root(spark) == spark.conf.get("spark.checkpoint.dir")


def test_lockstep_merging_is_the_fold():
    model = pieces.PieceModel.load(_tokenizer_assets.path("piece_bpe_32k.model"))
    rng = random.Random(2)
    words = ["".join(rng.choice(["a", "b", "th", "er", "▁", "日", "🙂", ".", "in", "g", "é", "\n", "zz"]) for _ in range(rng.randrange(0, 16))) for _ in range(3000)]
    made = pieces.Merger(model).fold(words)
    assert [np.frombuffer(x, np.int32).tolist() for x in made] == [model.fold(w) for w in words]


def test_long_words_take_the_heap():
    from sentencepiece import SentencePieceProcessor

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    model, library = pieces.PieceModel.load(path), SentencePieceProcessor(model_file=path)
    rng = random.Random(9)
    for size in (25, 60, 3000):
        word = "".join(rng.choice("thereatinglo") for _ in range(size))
        assert model.fold("▁" + word) == library.encode(word)
