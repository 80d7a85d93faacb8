import random
import re

import numpy as np
import pytest

import corpus_pipeline
from tests.conftest import SF
from tests.llm.test_operators import ODD, plain_passages, plain_quality
from tilejoin.llm import common, components, line_dedup, pii, quality_rules, queries, simhash

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def test_stages_hand_on_documents(spark):
    assert len(corpus_pipeline.STAGES) == 5
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    before = docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = common.materialize(stage(spark, docs, SF), name)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        assert 0.5 * before < docs.count() <= before
    ids = [r.doc_id for r in docs.select("doc_id").collect()]
    assert len(ids) == len(set(ids))
    assert docs.where("n_chars <> length(text)").isEmpty()
    packed = corpus_pipeline.run(spark, SF)
    assert {r.doc_id for r in packed.select("doc_id").collect()} == set(ids)


def test_scratch_of_a_run_is_cleared(spark, tmp_path):
    import os

    root = spark.conf.get("spark.checkpoint.dir")
    before = set(os.listdir(root)) if os.path.isdir(root) else set()
    corpus_pipeline.run(spark, SF).collect()
    left = {x.rsplit("-", 1)[0] for x in set(os.listdir(root)) - before}
    assert left <= {"pii_pseudonyms", "pieces"}  # what the last stage still reads


def plain_shingles(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", (text or "").lower())
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def plain_groups(texts, similarity=0.8):
    """The smallest id of each text's group: texts linked by the similarity of their shingle sets, wordless ones alike."""
    from collections import defaultdict

    sets = {d: plain_shingles(t) for d, t in texts.items()}
    root = {d: d for d in texts}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    def link(a, b):
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)

    wordless = [d for d, s in sets.items() if not s]
    for d in wordless[1:]:
        link(wordless[0], d)
    common_of, holders = defaultdict(int), defaultdict(list)
    for d in sorted(sets):
        for s in sets[d]:
            for e in holders[s]:
                common_of[e, d] += 1
            holders[s].append(d)
    for (a, b), n in common_of.items():
        if n >= similarity * (len(sets[a]) + len(sets[b]) - n):
            link(a, b)
    return {d: find(d) for d in texts}


def stage(name):
    return dict(corpus_pipeline.STAGES)[name]


def test_each_stage_against_a_plain_version(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    whole = {r.doc_id: r.text for r in docs.collect()}
    good = common.materialize(stage("quality_rules")(spark, docs, SF), "t")
    kept = {r.doc_id: r.text for r in good.collect()}
    verdict = {r.doc_id: r.kept for r in quality_rules.judge(quality_rules.measure(docs)).collect()}
    for d, text in whole.items():
        n, *_, repeat = plain_quality(text)
        if n < 20 or 100 * repeat > 30 * n:
            assert d not in kept
        assert (d in kept) == verdict[d]
    lined = common.materialize(stage("line_dedup")(spark, good, SF), "t")
    left = {r.doc_id: r.text for r in lined.collect()}
    want = {d: t for d, (t, n) in plain_passages(kept.items()).items() if n == 0 or t.strip(" ")}
    assert left == want
    single = common.materialize(stage("simhash_near_dedup")(spark, lined, SF), "t")
    alone = {r.doc_id: r.text for r in single.collect()}
    groups = plain_groups(left)
    assert set(alone) == {d for d, g in groups.items() if d == g}
    private = {r.doc_id: (r.text, r.n_chars) for r in stage("pii_pseudonyms")(spark, single, SF).collect()}
    cipher = pii.Feistel(queries.PII_KEY)
    assert private == {d: ((t := pii.pseudonymise(x, cipher)[0]), len(t)) for d, x in alone.items()}
    made = corpus_pipeline.run(spark, SF).groupBy("doc_id").sum("length").collect()
    assert {r[0] for r in made} == set(alone)


@pytest.mark.parametrize("name", [n for n, _ in corpus_pipeline.STAGES])
def test_odd_rows_in_each_stage(spark, documents, name):
    rows = [(d, t, None, "x", None) for d, t in ODD] + [(60, "long " * 50_000, "en", None, 5)]
    docs = documents(rows, COLUMNS)
    made = stage(name)(spark, docs, SF)
    if name != "best_fit_packing":
        assert made.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    made.collect()
    assert stage(name)(spark, documents([], COLUMNS), SF).collect() == []
    clash = documents([(*r, 1, 2) for r in rows], COLUMNS + ", n_words int, _c0 int")
    assert stage(name)(spark, clash, SF).count() == made.count()


@pytest.mark.parametrize(("share", "copies"), [(0.012, 150), (0.02, 150), (0.03, 90)])
def test_large_groups_at_the_edge_of_the_similarity(spark, documents, share, copies):
    """Over 64 copies of one text, each with its own edits: pairs lie on both sides of 0.8, and the shingle sets decide."""
    rng = random.Random(copies)
    vocabulary = [f"word{i}" for i in range(5000)]
    base = [rng.choice(vocabulary) for _ in range(400)]
    texts = {}
    for c in range(copies):
        words = list(base)
        for at in rng.sample(range(400), int(400 * share)):
            words[at] = f"own{c}x{at}"
        texts[c] = " ".join(words)
    for c in range(40):  # others that share a passage with all, and nothing else
        texts[1000 + c] = " ".join(base[:60] + [rng.choice(vocabulary) for _ in range(300)])
    groups = plain_groups(texts)
    kept = {r.doc_id for r in simhash.keep_one_of_each(documents(list(texts.items()))).collect()}
    want = {d for d, g in groups.items() if d == g}
    assert want <= kept  # no text goes without a partner of the similarity
    dropped = set(texts) - want
    assert len(dropped - kept) >= 0.9 * len(dropped)
    links = sum(groups[d] != d for d in texts)
    assert links == len(dropped)


def test_near_pairs_of_graded_similarity(spark, documents):
    rng, rows = random.Random(9), []
    for pair in range(150):
        words = [f"w{rng.randrange(10**6)}" for _ in range(rng.choice([60, 200, 700]))]
        other = list(words)
        for at in rng.sample(range(len(words)), max(1, int(len(words) * rng.choice([0.01, 0.02, 0.025, 0.03, 0.05])))):
            other[at] = "new"
        rows += [(2 * pair, " ".join(words)), (2 * pair + 1, " ".join(other))]
    texts = dict(rows)
    kept = {r.doc_id for r in simhash.keep_one_of_each(documents(rows)).collect()}
    sets = {d: plain_shingles(t) for d, t in rows}
    near = [p for p in range(150) if len(sets[2 * p] & sets[2 * p + 1]) >= 0.8 * len(sets[2 * p] | sets[2 * p + 1])]
    assert 30 < len(near) < 140 and len(texts) == 300
    gone = {d for d in texts if d not in kept}
    assert gone <= {2 * p + 1 for p in near}  # precision 1
    assert len(gone) >= 0.98 * len(near)  # recall
    assert np.all([d % 2 for d in gone])


def test_repeated_chunks_settle_their_pairs(spark, monkeypatch):
    """The stage's passages go by content-defined chunks first: their pairs of lines are settled and not compared again."""
    lines = [f"line {i} of a long passage" for i in range(40)]
    rows = [(1, "\n".join(["one", *lines])), (2, "\n".join(["two", "", *lines, "end"])), (3, "alone\nand short")]
    safe = spark.createDataFrame(rows, "_id long, _text string")
    settled = line_dedup._settled(safe, 4).collect()
    assert len(settled) >= 20 and {r["_id"] for r in settled} == {2} and all(2 <= r["idx"] < 41 for r in settled)
    left = {r.doc_id: (r.text, r.n_removed_lines) for r in line_dedup.remove_repeated_passages(safe.toDF("doc_id", "text"), every=4).collect()}
    assert left == {1: (rows[0][1], 0), 2: ("two\n\nend", 40), 3: (rows[2][1], 0)}
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    used, settled_of = [], line_dedup._settled
    monkeypatch.setattr(line_dedup, "_settled", lambda *a: used.append(a) or settled_of(*a))
    made = {r.doc_id: r.text for r in corpus_pipeline.lines(spark, docs, SF).collect()}
    plain = line_dedup.remove_repeated_passages(docs).where("n_removed_lines = 0 or trim(text) <> ''")
    assert len(used) == 1 and made == {r.doc_id: r.text for r in plain.collect()}


def test_near_copies_meet_at_a_hub_first(spark, documents, monkeypatch):
    """Sixty near copies share most keys: they are linked to a few of them, and only texts still apart are compared in pairs."""
    rng = random.Random(4)
    base = [f"w{rng.randrange(10**6)}" for _ in range(400)]
    rows = [(d, " ".join(base[:at] + [f"own{d}"] + base[at:])) for d, at in enumerate(rng.sample(range(400), 60))]
    rows += [(100 + d, " ".join(base[:200] + [f"x{d}y{i}" for i in range(200)])) for d in range(5)]
    counts, near_of = [], simhash._near_pairs
    monkeypatch.setattr(simhash, "_near_pairs", lambda pairs, *a: counts.append(pairs.count()) or near_of(pairs, *a))
    kept = {r.doc_id for r in simhash.keep_one_of_each(documents(rows)).collect()}
    assert kept == {0, 100, 101, 102, 103, 104}
    assert sum(counts) < 1000  # of 1,770 pairs of near copies


def test_near_copies_need_few_tables(spark, documents, monkeypatch):
    """A large group at the edge of the similarity takes as many jobs as any other; on many partitions, jobs are what takes disk and time."""
    rng = random.Random(6)
    base = [f"w{rng.randrange(10**6)}" for _ in range(200)]
    rows = []
    for d in range(120):
        words = list(base)
        for at in rng.sample(range(200), 5):
            words[at] = f"own{d}x{at}"
        rows.append((d, " ".join(words)))
    groups, written = plain_groups(dict(rows)), []
    for module in (simhash, components):
        monkeypatch.setattr(module, "materialize", lambda df, name, of=module.materialize: written.append(name) or of(df, name))
    kept = {r.doc_id for r in simhash.keep_one_of_each(documents(rows)).collect()}
    assert kept >= {d for d, g in groups.items() if d == g} and len(written) < 10
    # Dealt over blocks and joined by stars, all pairs meet as well.
    monkeypatch.setattr(simhash, "TOGETHER", 16)
    monkeypatch.setattr(simhash, "SHINGLES", 4096)
    monkeypatch.setattr(simhash, "FEW", 0)
    assert {r.doc_id for r in simhash.keep_one_of_each(documents(rows)).collect()} == kept


@pytest.mark.parametrize("kind", ["long", "string"])
def test_few_links_are_joined_in_one_task(spark, kind):
    rng = random.Random(8)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(5, 5), (None, 3)]
    frame = spark.createDataFrame(links, "a long, b long").selectExpr(f"cast(a as {kind}) a", f"cast(b as {kind}) b")
    stars, one = (sorted(map(tuple, components.connected_components(frame, "a", "b", few=few).collect())) for few in (0, 1000))
    assert stars == one and len(one) > 100


def test_settled_pairs_need_no_texts_again(spark, monkeypatch):
    """The pairs of lines are listed with the chunks: what is repeated is looked up in that list, not in the texts."""
    lines = [f"line {i} of a long passage" for i in range(40)]
    safe = spark.createDataFrame([(1, "\n".join(lines)), (2, "\n".join(["two", "", *lines])), (2, "\n".join(["other", "", *lines[20:]])), (None, "\n".join(lines))], "_id long, _text string")
    cut, frames = line_dedup._cut, []
    monkeypatch.setattr(line_dedup, "_cut", lambda frame, *a: frames.append(frame.columns) or cut(frame, *a))
    settled = line_dedup._settled(safe, 4).collect()
    assert {r["_id"] for r in settled} == {1, 2} and len(settled) == len(set(settled)) > 40
    assert frames and all("_drop" not in columns for columns in frames)
