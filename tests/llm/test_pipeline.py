"""Every stage on awkward rows: columns kept, decisions in effect, clean documents kept."""

import os

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from cohist.llm import bpe
from tests.llm.test_operators import DOCS, LONG, ROWS


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, DOCS).withColumns({"row_hash": F.lit(1), "fp": F.lit(2), "mix_copy": F.lit(3), "lid_lang": F.lit("x")})


def stage(name):
    return dict(corpus_pipeline.STAGES)[name]


@pytest.mark.parametrize("name", [n for n, _ in corpus_pipeline.STAGES[:-1]])
def test_columns_and_empty(spark, docs, name):
    out = stage(name)(spark, docs, "")
    assert out.columns == docs.columns and out.dtypes == docs.dtypes
    assert stage(name)(spark, docs.limit(0), "").count() == 0


@pytest.mark.parametrize("name", [n for n, _ in corpus_pipeline.STAGES])
def test_texts_pass_in_small_batches(spark, docs, name):
    """No stage hands all texts of a task to its worker at once."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    spark.conf.unset(key)
    stage(name)(spark, docs.limit(0), "")
    assert int(spark.conf.get(key)) <= 1000


def test_language_rejects_only_texts_without_letters(spark, docs):
    kept = [r.doc_id for r in stage("language_id")(spark, docs, "").collect()]
    assert sorted(kept, key=str) == sorted([r[0] for r in ROWS if r[0] not in (3, 4, 5, 8)], key=str)


def test_one_of_each_group_stays(spark, docs):
    out = [r.doc_id for r in stage("near_duplicates")(spark, docs, "").collect()]
    assert out.count(1) == 1 and 2 not in out and out.count(3) == 1 and 4 not in out and 5 not in out
    assert {6, 7, 8, 9, 10, 11, -3, None} <= set(out) and len(out) == len(set(out))


def test_edited_copies_go(spark):
    """Planted near copies at a similarity of 0.8 and more go, those below stay; similarity is counted here on the words."""
    r, rows, want = np.random.default_rng(3), [], set()
    grams = lambda w: {tuple(w[i : i + 5]) for i in range(len(w) - 4)}
    for i in range(150):
        base = [f"w{x}" for x in r.integers(0, 5000, int(r.integers(60, 400)))]
        copy = list(base)
        for at in r.integers(0, len(base), 1 + int(len(base) * r.uniform(0, 0.06))):
            copy[at] = f"new{at}"
        a, b = grams(base), grams(copy)
        rows += [(2 * i, " ".join(base), "en", "a", 0), (2 * i + 1, " ".join(copy).upper(), "en", "a", 0)]
        want |= {2 * i} if len(a & b) >= 0.8 * len(a | b) else {2 * i, 2 * i + 1}
    # A chain: each is similar to the next only, and all are one group.
    links = [[f"c{x}" for x in range(10 * k, 10 * k + 200)] for k in range(4)]
    rows += [(1000 + k, " ".join(w), "en", "a", 0) for k, w in enumerate(links)]
    got = [x.doc_id for x in stage("near_duplicates")(spark, spark.createDataFrame(rows, DOCS), "").collect()]
    assert 160 < len(want) < 290 and sorted(got) == sorted(want | {1000})


@pytest.mark.parametrize("tile", [1024, 24, 8])
def test_groups_of_any_size_against_all_pairs(spark, tile):
    """Components by tiles and mapped sets are those of all pairs, in groups below and above what a tile holds."""
    from cohist.llm import near_copies

    r, rows = np.random.default_rng(12), []
    for g, n in enumerate((70, 30, 3, 2, 2)):
        base = [f"g{g}w{x}" for x in r.integers(0, 400, 120)]
        for i in range(n):
            copy = list(base)
            for at in r.integers(0, 120, int(r.integers(0, 5))):
                copy[at] = f"x{g}-{i}-{at}"
            rows.append((len(rows), " ".join(copy)))
    rows += [(len(rows) + i, t) for i, t in enumerate(["", "  ", "one", "one", "two words"])]
    d = spark.createDataFrame(rows, "row_hash long, text string")
    prints = near_copies.prints(d)
    got = {x.row_hash: x.label for x in prints.select("row_hash", "fp").join(near_copies.classes(prints, d, tile=tile), "fp").collect()}
    sets = [{tuple(t.split()[i : i + 5]) for i in range(max(1, len(t.split()) - 4))} if t.split() else set() for _, t in rows]
    label = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if sets[i] == sets[j] or sets[i] and sets[j] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                old, new = label[i], label[j]
                label = [new if x == old else x for x in label]
    want, said = {}, {}
    for i, x in enumerate(label):
        want.setdefault(x, set()).add(i)
        said.setdefault(got[i], set()).add(i)
    assert sorted(map(sorted, want.values())) == sorted(map(sorted, said.values()))


def test_short_near_copies_go(spark):
    """Texts of eight and nine words, four and five shingles, at a similarity of 0.8 exactly: their fingerprints differ most."""
    r, rows = np.random.default_rng(9), []
    for i in range(700):
        w = [f"s{x}" for x in r.integers(0, 10**6, 9)]
        rows += [(2 * i, " ".join(w[:8]), "en", "a", 0), (2 * i + 1, " ".join(w), "en", "a", 0)]
    got = {x.doc_id for x in stage("near_duplicates")(spark, spark.createDataFrame(rows, DOCS), "").collect()}
    assert got == {2 * i for i in range(700)}


@pytest.mark.parametrize("pairs", [1 << 15, 50, 3])
def test_candidates_come_of_slices_of_the_fingerprints(monkeypatch, pairs):
    """What is near and shares a slice is found under the first one, and nothing else: against all pairs, for groups of any size."""
    from cohist.llm import near_copies as nc

    monkeypatch.setattr(nc, "PAIRS", pairs)
    r = np.random.default_rng(4)
    sim = r.integers(0, 2**64, (60, nc.LONGS), dtype=np.uint64)
    for i in range(30, 60):  # copies with some bits turned
        turned = np.zeros(nc.LONGS * 64, np.uint8)
        turned[r.choice(len(turned), int(r.integers(0, 330)), replace=False)] = 1
        sim[i] = sim[int(r.integers(0, 6))] ^ np.packbits(turned).view(np.uint64)
    n, cut = r.integers(80, 110, 60), nc.bit_slices(sim)
    assert cut.shape == (60, nc.SLICES) and cut.max() < 4096
    want, got = set(), set()
    for i in range(60):
        for j in range(i):
            d, same = int(nc.apart(sim[[i]], sim[[j]])[0]), np.flatnonzero(cut[i] == cut[j])
            assert d >= nc.SLICES or len(same)  # fewer bits than slices: one is shared for certain
            if len(same) and d <= nc.RADIUS and nc.apart(sim[[i], : nc.FIRST], sim[[j], : nc.FIRST])[0] <= nc.FIRST_RADIUS and min(n[i], n[j]) >= 0.8 * max(n[i], n[j]):
                want |= {(int(same[0]), i), (int(same[0]), j)}
    for s in range(nc.SLICES):
        by = np.lexsort((n, cut[:, s]))
        hit = nc._near_in_slice(cut[by, s], n[by], lambda low, high: sim[by[low:high]], s, 0.8)
        got |= {(s, int(i)) for i in by[hit]}
    assert len(want) > 20 and got == want


def test_rows_alike_in_some_columns(spark):
    """Rows with one id and text, equal or different elsewhere, are one group: one row stays."""
    text = "some words that are said more than once in this table of rows"
    rows = [(1, text, "en", "a", 5), (1, text, "en", "a", 5), (1, text, "en", "a", 6), (2, text, "en", "a", 5), (3, "quite another text with other words in it", "en", "a", 5), (3, "quite another text with other words in it", "en", "a", 5)]
    got = stage("near_duplicates")(spark, spark.createDataFrame(rows, DOCS), "").collect()
    assert sorted(r.doc_id for r in got) == [1, 3]


def test_secrets_are_masked(spark, docs):
    extra = spark.createDataFrame([(99, "my password=hunter2hunter2 ok", "en", "a", 29)], DOCS)
    out = {r.doc_id: r for r in stage("secrets")(spark, docs.select(*extra.columns).unionByName(extra), "").collect()}
    assert out[99].text == "my [assign] ok" and out[99].n_chars == len("my [assign] ok") and out[7].text == LONG and out[3].text is None


def test_mixing_repeats_and_drops(spark, docs):
    out = stage("mixing")(spark, docs, "").groupBy("doc_id").count().collect()
    assert all(1 <= r["count"] <= 6 for r in out)  # id 2 has two rows


def test_last_stage(spark, docs):
    assert stage("bpe")(spark, docs, "").count() == bpe.round_trip(docs).count() == len(ROWS)


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.001"), reason="no test tables")
def test_run(spark):
    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert out.count() > 100 and out.filter("not exact").count() == 0
