"""The class-conditional models against direct computation, and independence of layout."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from livecurve.llm import toxicity

SF = "/root/testdata/sf0.1"


@pytest.fixture(scope="module")
def tables(spark):
    return spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")


@pytest.fixture(scope="module")
def model(tables):
    return toxicity.fit(*tables)


def test_probabilities_sum_to_one(model):
    for c in (0, 1):
        assert model.p[c].sum() + model.p_none[c] == pytest.approx(1) and (model.p[c] > 0).all()
        assert len(model.before) and (model.back[c] > 0).all() and (model.back[c] <= 1).all()


def brute(model, counts, context, word, cls):
    """From a table of pairs of the kept expressions."""
    p = dict(zip(model.word.tolist(), model.p[cls], strict=True)).get(word, model.p_none[cls])
    row = {k: v for (u, k), v in counts.items() if u == context}
    return row.get(word, 0.0) + (1 - sum(row.values())) * p


def test_bigrams_after_a_context_sum_to_one():
    word = np.array([11, 22, 33], np.int64)
    uni = {"word": word, "n0": np.array([50, 2, 40]), "n1": np.array([3, 45, 38]), "follows": np.array([9, 4, 12])}
    pair = np.array([101, 102], np.int64)
    bi = {"before": np.array([11, 11], np.int64), "pair": pair, "n0": np.array([0, 30]), "n1": np.array([28, 1])}
    ctx = {"before": np.array([11], np.int64), "n0": np.array([60]), "n1": np.array([35])}
    m = toxicity.Model(uni, bi, ctx, (100, 100))
    assert len(m.pair) == 2
    for c, n, total in ((0, [0, 30], 60), (1, [28, 1], 35)):
        kept = {(11, w): max(k - toxicity.DISCOUNT, 0) / total for w, k in zip((22, 33), n, strict=True)}
        assert list(m.disc[c]) == pytest.approx(list(kept.values())) and m.back[c][0] == pytest.approx(1 - sum(kept.values()))
        assert sum(brute(m, kept, 11, w, c) for w in (11, 22, 33, 99)) == pytest.approx(1)


def test_scores_do_not_depend_on_partitions(tables):
    docs, labels = tables
    got = []
    for n in (2, 7):
        d = docs.repartition(n, F.xxhash64("doc_id", F.lit(n)))
        got.append({r["doc_id"]: r["score"] for r in toxicity.score(d, toxicity.fit(d, labels.repartition(n))).collect()})
    assert got[0] == got[1]


def test_fit_with_nulls_ties_and_clashes(spark):
    rows = [(i, f"{'vile awful nasty' if i % 2 else 'kind gentle calm'} word{i} text here", i % 2) for i in range(60)]
    docs = spark.createDataFrame([(i, t, "x") for i, t, _ in rows] + [(None, "no id", "x"), (5, None, "x"), (61, "", "x")] + [(i, t, "x") for i, t, _ in rows[:9]], "doc_id long, text string, toxic string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows] + [(None, 1), (61, None), (3, 1), (999, 0)], "doc_id long, toxic int")
    m = toxicity.fit(docs, labels)
    got = {r["doc_id"]: r["predicted"] for r in toxicity.score(docs, m).collect() if r["doc_id"] in range(60) and r["doc_id"] != 5}
    assert all(got[i] == y for i, _, y in rows if i != 5)
    assert toxicity.fit(docs, labels.limit(0)) is None and toxicity.fit(docs.limit(0), labels) is None
    assert toxicity.score(docs, None).count() == 72
