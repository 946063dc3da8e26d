"""The stages' decisions on the smallest table."""

import random

import corpus_pipeline
from livecurve.llm import decontaminate, ngram_join, quality_rules

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, docs = docs, corpus_pipeline.cut(stage(spark, docs, SF))
        assert docs.columns == columns
        kept[name] = (before, docs)
    a, b = kept["quality_rules"]
    good = {r["doc_id"] for r in quality_rules.verdict(quality_rules.ledger(a)).where("kept").collect()}
    assert {r["doc_id"] for r in b.collect()} == good
    a, b = kept["ngram_jaccard_join"]
    groups = {r["component_id"] for r in ngram_join.cluster(a).collect()}
    assert {r["doc_id"] for r in b.collect()} == groups
    a, b = kept["benchmark_decontamination"]
    bad = decontaminate.overlap(a, spark.read.parquet(f"{SF}/benchmark.parquet")).where("contaminated").count()
    assert b.count() == a.count() - bad
    assert corpus_pipeline.run(spark, SF).where("same").count() == docs.count()


POLISH = ("Wczoraj rano poszliśmy z siostrą na targ, żeby kupić świeże warzywa i chleb na cały tydzień. Sprzedawczyni opowiadała nam, jak tego lata susza zniszczyła jej ogród, "
          "ale mimo to udało się zebrać trochę pomidorów. Po powrocie ugotowałyśmy zupę, a wieczorem sąsiedzi przyszli na herbatę i długo rozmawialiśmy o dawnych czasach. ")


def test_language_stage_drops_gibberish_and_unlearned_languages(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    clean = quality_rules.apply_policy(docs)
    rng = random.Random(3)
    junk = [" ".join("".join(rng.choice(letters) for _ in range(rng.randint(2, 9))) for _ in range(n)) for letters in ("abcdefghijklmnopqrstuvwxyz", "bcdfghjklmnpqrstvwxz") for n in (12, 60, 400)]
    bad = [*junk, POLISH, POLISH * 5]
    extra = spark.createDataFrame([(10**9 + i, x) for i, x in enumerate(bad)], "doc_id long, text string")
    kept = corpus_pipeline.language(spark, clean.unionByName(extra, allowMissingColumns=True), SF).select("doc_id").toPandas().doc_id
    assert not (kept >= 10**9).any()
    assert len(kept) == clean.count()
