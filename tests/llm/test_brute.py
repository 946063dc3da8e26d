"""Operators without a SQL form against brute force."""

import collections
import hashlib
import math
import random
import zlib

import duckdb
import numpy as np
import pytest

from livecurve.llm import chat_format, components, decontaminate, language_id, lm_score, ngram_join, quality_rules, sentence_pieces, sharding, textbytes, toxicity, url_filter

SF = "/root/testdata/sf0.001"


def near_copies(seed):
    r, rows = random.Random(seed), []
    common = [f"c{k}" for k in range(60)]
    for size, copies in [(200, 90), (40, 50), (90, 40)] + [(r.choice([3, 6, 12, 30, 60, 120]), r.choice([1, 3, 8])) for _ in range(25)]:
        base = [r.choice(common) if r.random() < 0.3 else f"w{r.randrange(4000)}" for _ in range(size)]
        for _ in range(copies):
            w = list(base)
            for _ in range(r.randrange(0, 2 + size // 30)):
                w[r.randrange(size)] = f"x{r.randrange(99999)}"
            rows.append((len(rows), " ".join(w)))
    r.shuffle(rows)
    return rows


def linked(rows, width, percent):
    sets, parent = {}, {}
    for i, t in rows:
        w = t.lower().split()
        sets[i] = frozenset({tuple(w[j : j + width]) for j in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else ()))
        parent[i] = i

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    order = sorted(sets)
    for a in order:
        for b in order:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize(("width", "percent"), [(3, 90), (5, 80)])
def test_join(spark, width, percent):
    rows = near_copies(5)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.cluster(spark.createDataFrame(rows, "doc_id long, text string"), width, percent).collect()}
    assert got == linked(rows, width, percent)


def test_linked_sets_share_enough_keys():
    """Also where all tokens are frequent, so that pairs are indexed."""
    r = np.random.Generator(np.random.PCG64(3))
    levels = r.integers(0, 60, ngram_join.CELLS).astype(np.uint8)
    for percent in (80, 90):
        for frequent in (-1, 20, 60):
            for _ in range(300):
                n = int(r.integers(ngram_join.least_size(percent), 400))
                x = np.unique(r.integers(0, 2**63, n, dtype=np.uint64))
                drop = int(r.integers(0, max(1, n * (100 - percent) // 100) + 1))
                y = np.unique(np.concatenate([x[drop:], r.integers(0, 2**63, int(r.integers(0, drop + 1)), dtype=np.uint64)]))
                common = len(np.intersect1d(x, y))
                if 100 * common < percent * (len(x) + len(y) - common) or min(len(x), len(y)) < ngram_join.least_size(percent):
                    continue
                shared = np.intersect1d(ngram_join.keys_of(x, levels, frequent, percent), ngram_join.keys_of(y, levels, frequent, percent))
                assert sum(ngram_join.EXTRA + 1 if k & np.uint64(1) else 1 for k in shared) > ngram_join.EXTRA


def test_span_hashes_by_running_sums(monkeypatch):
    rng = np.random.Generator(np.random.PCG64(2))
    buf = rng.integers(97, 101, 5000).astype(np.uint8)
    s = np.sort(rng.choice(4900, 700, replace=False))
    e = np.minimum(s + rng.integers(1, 9, 700), np.append(s[1:], 5000))
    fast = textbytes.span_hashes(buf, s, e)
    monkeypatch.setattr(textbytes, "RUNNING", 64)
    assert (fast == textbytes.span_hashes(buf, s, e)).all()
    monkeypatch.setattr(textbytes, "RUNNING", 0)
    assert (fast == textbytes.span_hashes(buf, s, e)).all()
    text = {bytes(buf[a:b]): h for a, b, h in zip(s, e, fast.tolist(), strict=True)}
    assert len(set(text.values())) == len(text) and all(text[bytes(buf[a:b])] == h for a, b, h in zip(s, e, fast.tolist(), strict=True))


def test_components(spark):
    r = random.Random(1)
    edges = [(i, i + 1) for i in range(60)] + [(r.randrange(100, 200), r.randrange(100, 200)) for _ in range(80)]
    got = {x["node"]: x["label"] for x in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    parent = {n: n for e in edges for n in e}
    for _ in range(200):
        for a, b in edges:
            parent[a] = parent[b] = min(parent[a], parent[b])
    want = {n: p for n, p in parent.items() if any(n in e and e[0] != e[1] for e in edges)}
    assert got == want
    r.shuffle(edges)
    some = [spark.createDataFrame(x, "a long, b long") for x in (edges[:50], edges[50:])]
    steps = components.extended(components.components(some[0]), some[1]).collect()
    assert len(steps) == len(want) and {x["node"]: x["label"] for x in steps} == want
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0
    assert components.extended(components.components(some[0]), some[1].limit(0)).count() == components.components(some[0]).count()


def test_matrix_has_its_margins_and_is_uniform():
    sizes, cap = [10, 0, 7, 30], [16, 16, 15]
    for seed in range(20):
        m = sharding.communication_matrix(sizes, cap, seed)
        assert [sum(r) for r in m] == sizes and [sum(c) for c in zip(*m, strict=True)] == cap
    rng = np.random.Generator(np.random.PCG64(1))
    big = [sharding.hypergeometric(rng, 6 * 10**8, 6 * 10**8, 1000) for _ in range(400)]
    assert abs(np.mean(big) - 500) < 5 and 8 < np.std(big) < 25


def test_shards(spark):
    rows = sharding.assign(spark.range(1000).repartition(7), 16).toPandas()
    n = rows.groupby("shard").slot.agg(["count", "min", "max", "nunique"])
    assert n["count"].max() - n["count"].min() <= 1 and (n["max"] == n["count"] - 1).all() and (n["nunique"] == n["count"]).all() and rows.id.nunique() == 1000


def test_rules_by_brute_force(spark):
    text = "a b c d e f g h i\n" * 3 + "# $ x\n\n|\n" + "|\n"
    got = quality_rules.ledger(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    w = text.split()
    win = collections.Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
    hit = {i + j for i in range(len(w) - 7) if win[tuple(w[i : i + 8])] > 1 for j in range(8)}
    lines = [x for x in text.split("\n") if x.split()]
    assert (got["n_words"], got["word_chars"], got["n_symbols"], got["n_dup_lines"], got["n_repeat_words"]) == (len(w), sum(map(len, w)), 4, len(lines) - len(set(lines)), len(hit))


def test_ablation(spark):
    book = quality_rules.verdict(quality_rules.ledger(spark.read.parquet(f"{SF}/documents.parquet")))
    rejected = book.where("NOT kept").count()
    rows = quality_rules.ablation(book).collect()
    assert sum(r["n_only"] for r in rows) <= rejected <= sum(r["n_failed"] for r in rows)


def test_language_held_out(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = language_id.query(spark, "/root/testdata/sf0.01").where("held_out").join(docs.select("doc_id", "lang"), "doc_id").toPandas()
    assert (got.lang == got.lang_pred).mean() > 0.98


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    got = toxicity.query(spark, sf).where("held_out").join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").toPandas()
    bad, good = got[got.toxic == 1], got[got.toxic == 0]
    assert (bad.predicted == 1).mean() > 0.8 and (good.predicted == 0).mean() > 0.98


def test_no_limit_on_expressions(spark, monkeypatch):
    monkeypatch.setattr(toxicity, "MOST", 20, raising=False)
    sf = "/root/testdata/sf0.1"
    m = toxicity.fit(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    assert len(m.word) > 20 and len(m.pair) > 0 and len(m.before) <= len(m.pair)


def test_base_score(spark):
    got = {r["doc_id"]: r for r in lm_score.query(spark, SF).collect()}
    rows = duckdb.sql(f"select doc_id, text from '{SF}/documents.parquet'").fetchall()
    end = object()
    tok = {i: (t or "").encode().lower().split() + [end] for i, t in rows}
    train = {i for i in tok if zlib.crc32(str(i).encode()) % 10}
    c = collections.Counter(w for i in train for w in tok[i])
    n, v = sum(c.values()), len(c)
    for i, w in tok.items():
        r = got[i]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"], r["held_out"]) == (len(w), sum(c[x] > 0 for x in w), n, i not in train)
        assert r["base_score"] == pytest.approx(sum(math.log10((c[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w))
    assert sum(r["score"] for r in got.values()) > sum(r["base_score"] for r in got.values())


def test_model_is_a_distribution():
    rng = np.random.Generator(np.random.PCG64(0))
    m = lm_score.Model([(k * 1000003, 50 - k) for k in range(40)], 10, rng.uniform(0.1, 9, 1 << lm_score.DEPTH))
    for t in m.tables:
        t[:] = rng.normal(size=t.shape)
    history = np.array([77 << 50, 99 << 51], np.uint64)
    total = sum(math.exp(m.run(np.array([3, 9, 0]), np.array([0, 1, i]), np.zeros(3, int), np.append(history, np.uint64(0)))[2]) for i in range(41))  # frequent words and the end mark
    n = 1 << lm_score.DEPTH  # and every sub-class of the others
    words = np.stack([np.full(n, history[0]), np.full(n, history[1]), np.arange(n, dtype=np.uint64) << np.uint64(64 - lm_score.DEPTH)], axis=1).ravel()
    got = m.run(np.tile([3, 9, 5], n), np.tile([0, 1, -1], n), np.repeat(np.arange(n), 3), words)[2::3]
    assert total + np.exp(got).sum() == pytest.approx(1, abs=1e-3)


def test_model_beats_the_base_on_held_out_texts(spark):
    got = lm_score.query(spark, "/root/testdata/sf0.01").where("held_out").agg({"score": "sum", "base_score": "sum", "n_tokens": "sum"}).first()
    assert (got["sum(score)"] - got["sum(base_score)"]) / got["sum(n_tokens)"] > 0.1


def test_pieces_are_those_of_the_library(spark):
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=sentence_pieces.default_model())
    rows = dict(duckdb.sql(f"select doc_id, text from '{SF}/documents.parquet'").fetchall())
    for r in sentence_pieces.query(spark, SF).collect():
        ids = np.array(m.encode(rows[r["doc_id"]]), np.int32)
        assert r["ids_sha256"] == hashlib.sha256(ids.tobytes()).hexdigest() and r["same"] and r["n_tokens"] == len(ids)
    c, rng = sentence_pieces.coder(sentence_pieces.load()), random.Random(3)
    odd = ["".join(rng.choice(" \t\nabcdeéñß  thein.,0123漢字😀　<s>") for _ in range(rng.randrange(60))) for _ in range(3000)] + [" " * k for k in range(40)]
    assert list(c.encode(odd)) == m.encode(odd) and [c.decode(x) for x in c.encode(odd)] == [t for t in odd]


def test_long_unbroken_texts_and_foreign_models(tmp_path):
    import time

    import sentencepiece

    c = sentence_pieces.coder(sentence_pieces.load())
    m = sentencepiece.SentencePieceProcessor(model_file=sentence_pieces.default_model())
    rng = random.Random(5)
    words = [w for (t,) in duckdb.sql(f"select text from '{SF}/documents.parquet' where text is not null").fetchall() for w in t.split()]
    for text in ("a" * 50_000, "".join(rng.choice("etaoinshr") for _ in range(30_000)), "".join(rng.choice(words) for _ in range(8_000))):
        assert list(c.encode([text])) == [m.encode(text)]
    text, began = "".join(rng.choice(words) for _ in range(220_000))[:1_000_000], time.process_time()
    assert len(text) == 1_000_000 and c.decode(next(iter(c.encode([text])))) == text
    assert time.process_time() - began < 60
    bad = {"ids": [0, 1], "pieces": ["a", "b"], "scores": [0.0, -1.0], "bytes": {}, "unknown": 2, "size": 3}
    assert sentence_pieces.Coder(bad).deep == 1 and len(list(sentence_pieces.Coder(bad).encode(["ab"]))) == 1


def test_models_of_another_kind_are_refused(monkeypatch):
    class Other:
        def __getattr__(self, name):
            return getattr(real, name)

        def encode(self, texts):
            return [[7] for _ in texts]

    import sentencepiece

    real = sentencepiece.SentencePieceProcessor(model_file=sentence_pieces.default_model())
    monkeypatch.setattr(sentencepiece, "SentencePieceProcessor", lambda model_file: Other())
    with pytest.raises(ValueError, match="byte-pair"):
        sentence_pieces.load()


def test_url_rules(spark):
    got = url_filter.query(spark, SF).collect()
    for r in got:
        best = max(((h + p, v) for v, h, p in url_filter.RULES if (r["host"] == h or r["host"].endswith("." + h)) and r["path"].startswith(p)), key=lambda x: len(x[0]), default=(None, None))
        assert r["rule"] == best[0] and (best[1] is None or r["verdict"] == best[1])
    assert len(got) == spark.read.parquet(f"{SF}/pages.parquet").count()


def test_template_tree_decides_what_no_rule_does(spark):
    deep = "/p/q/r/s/t"
    rules = (*url_filter.RULES, ("block", "deep.org", f"{deep}/x1/"), ("allow", "deep.org", f"{deep}/y1/"), ("block", "split.org", "/bad/"), ("allow", "split.org", "/good/"))
    urls = [f"http://a.net/{x}/{i}" for i in range(20) for x in ("fr", "es")] + [f"http://deep.org{deep}/{x}1/{i}" for i in range(30) for x in "xy"]
    urls += [f"http://split.org/{x}/{i}" for i in range(30) for x in ("bad", "good")]
    open_ = {"http://a.net/en/7/": "block", "http://a.net": "block", "http://b.org/en/7": "allow", "http://a.org/fr/7": "allow", f"http://deep.org{deep}/x2/5": "block", f"http://deep.org{deep}/y2/5": "allow", "http://split.org/new/5": "allow"}
    urls += list(open_)
    got = url_filter.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), rules).collect()
    assert len(got) == len(urls)
    for r in got:
        if urls[r["page_id"]] in open_:
            assert r["rule"] is None and r["verdict"] == open_[urls[r["page_id"]]], r


@pytest.mark.parametrize(("name", "sql", "query"), [("op3", decontaminate.SQL, decontaminate.query), ("op6", quality_rules.sql(), quality_rules.query), ("op10", chat_format.SQL, chat_format.query)])
def test_sql(spark, name, sql, query):
    con = duckdb.connect()
    for t in ("documents", "benchmark", "conversations"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = query(spark, SF)
    rel = con.execute(sql)
    names = [x[0] for x in rel.description]
    cols = sorted(df.columns)
    assert sorted(names) == cols
    assert sorted(tuple(r) for r in df.select(*cols).collect()) == sorted(tuple(r[names.index(c)] for c in cols) for r in rel.fetchall())


def test_short_items_and_overlaps(spark):
    docs = spark.createDataFrame([(1, "a b c d e f g h i j k l"), (2, "q r a"), (3, "B c")], "doc_id long, text string")
    items = spark.createDataFrame([("x", "b c"), ("y", "a b c d e f g h i j k"), ("z", "q"), ("w", "zz")], "item_id string, text string")
    got = {r["doc_id"]: (r["n_hit"], r["item_ids"]) for r in decontaminate.overlap(docs, items).collect()}
    assert got == {1: (11, ["x", "y"]), 2: (1, ["z"]), 3: (2, ["x"])}
