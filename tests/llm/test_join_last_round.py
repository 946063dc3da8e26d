"""The pairwise round of the join: every link, and no join of a heavy key with itself."""

import random
import re

from livecurve.llm import ngram_join

from .test_brute import linked, near_copies


def test_last_round_finds_all_links_without_joining_heavy_keys(spark, monkeypatch):
    """Large near copies and 300 texts that share a passage only, all in heavy keys, without leader rounds.  A join of
    a heavy key with itself is split into thousands of tasks, whose events filled the driver's memory."""
    monkeypatch.setattr(ngram_join, "LEADER_ROUNDS", 0)
    monkeypatch.setattr(ngram_join, "BLOCK", 128)
    plans, cut = [], ngram_join.cut

    def seen(df, what="cut"):
        if what == "op1-ask":
            plans.append(df._jdf.queryExecution().optimizedPlan().toString())
        return cut(df, what)

    monkeypatch.setattr(ngram_join, "cut", seen)
    rng = random.Random(4)
    rows, passage = near_copies(5), " ".join(f"p{k}" for k in range(60))
    rows += [(len(rows) + i, f"{passage} " + " ".join(f"o{rng.randrange(10**6)}" for _ in range(30))) for i in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.cluster(docs, 5, 80).collect()}
    assert got == linked(rows, 5, 80)
    assert len(plans) == 2
    assert not re.search(r"\(key#\d+L? = key#\d+L?\)", plans[-1])
