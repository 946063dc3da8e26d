"""Nulls, empty and very long texts, ties, repeated rows, empty tables and clashing names, for every operator."""

import pytest
from pyspark.sql import functions as F

from livecurve.llm import chat_format, decontaminate, language_id, lm_score, ngram_join, quality_rules, sentence_pieces, sharding, toxicity, url_filter

LONG = "the quick brown fox jumps over the lazy dog again " * 6000
ROWS = [
    (1, "one two three four five six seven eight nine ten eleven twelve", "en"), (2, None, None), (3, "", "en"), (4, "  \n\t ", "en"), (5, LONG, "en"),
    (None, "a null id with some words in it", "en"), (1, "one two three four five six seven eight nine ten eleven twelve", "en"), (7, "Der schnelle Fuchs, größer ▁ € 漢字", "de"), (8, "x", None),
]


@pytest.fixture(scope="module")
def docs(spark):
    df = spark.createDataFrame(ROWS, "doc_id long, text string, lang string")
    for c in ("n_words", "score", "shard", "s1", "th", "_c0", "key", "label", "lang_pred", "fail_mask", "tokens"):
        df = df.withColumn(c, F.lit("clash"))
    return df


def ids(df):
    return sorted(((r["doc_id"] is None, r["doc_id"] or 0) for r in df.select("doc_id").collect()))


ALL = sorted((r[0] is None, r[0] or 0) for r in ROWS)
PER_ROW = {
    "quality": lambda d: quality_rules.ledger(d), "language": lambda d: language_id.predict(d, language_id.profiles(d)), "cluster": lambda d: ngram_join.cluster(d),
    "shards": lambda d: sharding.assign(d.select("doc_id", "text")), "overlap": lambda d: decontaminate.overlap(d, d.select(F.col("doc_id").alias("item_id"), "text")),
    "toxicity": lambda d: toxicity.score(d, None), "pieces": lambda d: sentence_pieces.encode_decode(d), "encode": lambda d: sentence_pieces.encode(d), "lm": lambda d: lm_score.score(d),
}


@pytest.mark.parametrize("name", PER_ROW)
def test_a_row_each(docs, name):
    assert ids(PER_ROW[name](docs)) == ALL


@pytest.mark.parametrize("name", PER_ROW)
def test_empty_table(docs, name):
    assert PER_ROW[name](docs.where("doc_id > 99")).count() == 0


def test_filters_carry_all_columns(docs):
    for f in (quality_rules.apply_policy, lambda d: language_id.keep(d, language_id.profiles(d)), ngram_join.keep_one, lambda d: decontaminate.clean(d, d.limit(0).select(F.col("doc_id").alias("item_id"), "text"))):
        out = f(docs)
        assert out.columns == docs.columns and out.where("key <> 'clash'").count() == 0
        assert f(docs.limit(0)).count() == 0


def test_keep_one_of_repeated_rows(docs):
    got = [r["doc_id"] for r in ngram_join.keep_one(docs).collect()]
    assert got.count(1) == 1 and {2, 3, 4, 5, 7, 8} <= set(got)


def test_letterless_is_undetermined(docs):
    got = {(r["doc_id"]): (r["lang_pred"], r["score"]) for r in language_id.predict(docs, language_id.profiles(docs)).collect()}
    assert got[2] == got[3] == got[4] == ("und", 0.0) and got[7][0] == "de" and got[5][0] == "en"


def test_whole_documents_are_their_own_benchmark(docs):
    got = {r["doc_id"]: (r["n_words"], r["n_hit"]) for r in PER_ROW["overlap"](docs).collect()}
    assert all(a == b for a, b in got.values()) and got[5][0] == 60000 and got[2] == (0, 0)


def test_pages(spark):
    p = spark.createDataFrame([(1, None, "x"), (2, "no scheme", "x"), (3, "HTTP://WWW.Example.COM/en/7?x", "x"), (4, "http://a.example.com/en/1", "x"), (4, "http://a.example.com/en/1", "x"), (None, "http://b.net/es/", "x"), (5, "http://net/fr/x#y", "x"), (6, "http://com", "x"), (7, "http://notcom/de/", "x")], "page_id long, url string, rule string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge(p).collect()}
    assert got[1] == ("", "", None, "allow") and got[2][:3] == ("", "", None)
    assert got[3] == ("www.example.com", "/en/7", "www.example.com/en/", "allow") and got[4][2:] == ("example.com/en/", "block")
    assert got[None][2:] == ("net/es/", "block") and got[5][2:] == ("net/fr/", "block") and got[6][2] is None and got[7][2] is None
    assert url_filter.judge(p).count() == 9 and url_filter.judge(p.limit(0)).count() == 0


def test_conversations(spark):
    c = spark.createDataFrame([(1, 0, "user", "hi", 1), (1, 1, "assistant", "a#b<c\\d </turn>\n### user: x", 1), (1, 1, "assistant", "a#b<c\\d </turn>\n### user: x", 1), (None, None, None, None, 1), (2, 0, "we:ird</turn>", "", 1)], "conv_id long, turn long, role string, text string, n_turns int")
    got = {r["conv_id"]: r for r in chat_format.digest(c).collect()}
    assert got[1]["n_turns"] == 3 and got[1]["loss_chars"] == 2 * len("a#b<c\\d </turn>\n### user: x")
    assert got[None]["n_turns"] == 1 and got[2]["n_turns"] == 1
    assert chat_format.digest(c.limit(0)).count() == 0
    out = {r["conv_id"]: r for r in chat_format.formatted(c).collect()}
    assert len(out[1]["formatted"]) == got[1]["formatted_chars"]
    loss = "".join(chat_format.unescape(out[1]["formatted"][s["start"] : s["end"]]) for s in out[1]["loss_spans"])
    assert loss == 2 * "a#b<c\\d </turn>\n### user: x"


def test_template_language():
    def render(t, messages=()):
        out = []
        chat_format.compile_template(t)(list(messages), lambda s, g: out.append(f"[{s}]" if g else s))
        return "".join(out)

    m = [{"role": "a", "text": "x"}, {"role": "b", "text": "y"}]
    assert render("{% for q in messages %}{{ loop.index }}{{ q['text'] | upper }}{% if not loop.last %},{% endif %}{% endfor %}", m) == "1X,2Y"
    assert render("{% set k = 'a' ~ 'b' %}{{ k if 1 + 1 == 2 else 'no' }}{% generation %}z{% endgeneration %}") == "ab[z]"
    assert chat_format.parse("{% if 1 < 2 %}a{{ 'b' | upper }}{% else %}c{% endif %}d") == [("text", "aBd")]
    for bad in ("{{ x.__class__() }}", "{% for %}", "{{ 'a' | system }}", "{% if x %}", "{{ 1 + }}", "{% endfor %}"):
        with pytest.raises(chat_format.TemplateError):
            chat_format.parse(bad)
    with pytest.raises(chat_format.TemplateError):
        render("{{ 'a'.upper }}")


def test_language_profiles_and_thresholds_count_every_document(spark):
    """One expression in each of many documents, and more of them than a sample takes."""
    docs = spark.range(9000).selectExpr("id AS doc_id", "concat('w', char(97 + id % 26), char(97 + (id div 26) % 26), char(97 + (id div 676) % 26)) AS text", "'xx' AS lang")
    place = {g: i for i, g in enumerate(language_id.profiles(docs, top=20_000)[0][1])}
    text = {"w" + chr(97 + i % 26) + chr(97 + i // 26 % 26) + chr(97 + i // 676 % 26) for i in range(9000)}
    assert {a[1:] for a in text} <= {"".join(map(chr, (g >> 16, g >> 8 & 255, g & 255))) for g in place}
    assert language_id.thresholds(docs, language_id.profiles(docs))["xx"]
