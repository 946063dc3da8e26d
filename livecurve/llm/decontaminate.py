"""Benchmark decontamination by a prefix-filtered set join, in DataFrame operations only.

An item's window is ``WINDOW`` consecutive words (all its words if it has fewer).  A window is a set of word
shingles that a document must contain whole, so a single one of them is a necessary prefix: the rarest in
the documents.  One pass counts how often each benchmark shingle occurs; windows with a shingle that never
occurs are out.  A second pass joins the documents' shingles with the remaining prefixes, bounds the
position (the window must fit where the prefix puts it) and compares the words themselves, so hash
collisions cannot matter.  Only verified hits and one row per document leave that pass.

The benchmark side is broadcast in blocks of at most ``BLOCK`` windows, one pass each beyond the first.

Edge cases: null or empty documents have no words and no hits; items without words are ignored; a null
item_id counts as the empty string; repeated document rows each get their row; further columns are ignored
by ``overlap`` and carried by ``clean``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import ascii_lower, cut, drop_cut, narrow

WINDOW = 10
SHINGLE = 3
BLOCK = 200_000
BETWEEN = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def word_array(text: Column) -> Column:
    """The words of the lower-cased text.  Splitting is linear in the text; extracting every match copies the
    text at each, which is quadratic in long ones."""
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), BETWEEN), "")


def item_windows(benchmark: DataFrame) -> DataFrame:
    """(item_id, win, len): the distinct windows of each item; ``win`` is its words joined by a space."""
    b = narrow(benchmark, item_id="string", text="string").select(F.coalesce("item_id", F.lit("")).alias("item_id"), word_array(F.col("text")).alias("w"))
    size = F.least(F.size("w"), F.lit(WINDOW))
    b = cut(b.where(F.size("w") > 0), "op3-items").withColumn("len", size)  # else each window would split its text anew
    starts = F.sequence(F.lit(1), F.size("w") - F.col("len") + 1)
    texts = F.transform(starts, lambda i: F.array_join(F.slice("w", i, F.col("len")), " "))
    b = b.select("item_id", "len", texts.alias("wins"))  # rows of the explosion do not carry the item's words
    return b.select("item_id", F.explode("wins").alias("win"), "len").distinct()


def _shingles(windows: DataFrame) -> DataFrame:
    """(win, len, w, at, key): each window's shingles and their hashes."""
    w = windows.withColumn("w", F.split("win", " ")).withColumn("q", F.least(F.col("len"), F.lit(SHINGLE)))
    w = w.withColumn("at", F.explode(F.sequence(F.lit(0), F.col("len") - F.col("q"))))
    part = [F.get("w", F.col("at") + j) for j in range(SHINGLE)]
    key = F.when(F.col("q") == 3, F.xxhash64(*part)).when(F.col("q") == 2, F.xxhash64(*part[:2])).otherwise(F.xxhash64(part[0]))
    return w.withColumn("key", key)


def _positions(docs: DataFrame, short: bool) -> DataFrame:
    """A row per shingle (``key``, ``pos``) and, with a null key, one per document."""
    d = docs.withColumn("n_words", F.size("w").cast("long"))
    d = d.select("*", F.posexplode(F.concat("w", F.array(F.lit("")))).alias("pos", "w0"))
    w1, w2 = F.get("w", F.col("pos") + 1), F.get("w", F.col("pos") + 2)
    left = F.col("n_words") - F.col("pos")
    key = F.when(left >= 3, F.xxhash64("w0", w1, w2))
    if short:
        keys = F.array(key, F.when(left >= 2, F.xxhash64("w0", w1)), F.when(left >= 1, F.xxhash64("w0")))
        d = d.select("*", F.posexplode(keys).alias("which", "key"))
        return d.where(F.col("key").isNotNull() | ((left == 0) & (F.col("which") == 0))).drop("which")
    return d.withColumn("key", key).where((left >= 3) | (left == 0))


def overlap(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, n_words, n_hit, n_items, item_ids, contaminated), one row per document row."""
    windows = cut(item_windows(benchmark), "op3-windows")
    texts = windows.groupBy("win", "len").agg(F.count("*").alias("n_items"))
    n_windows, shortest = texts.agg(F.count("*"), F.coalesce(F.min("len"), F.lit(WINDOW))).first()
    short, blocks = shortest < SHINGLE, max(1, -(-n_windows // BLOCK))
    block = F.pmod(F.xxhash64("win"), F.lit(blocks))
    d = narrow(docs, doc_id="long", text="string")
    d = d.select("doc_id", F.xxhash64("text").alias("th"), word_array(F.col("text")).alias("w"))

    shingles = cut(_shingles(texts.withColumn("block", block)), "op3-shingles")
    seen = None
    for i in range(blocks):
        keys = shingles.where(F.col("block") == i).select("key").distinct()
        got = _positions(d.select("w"), short).join(F.broadcast(keys), "key").groupBy("key").agg(F.count("*").alias("n"))
        seen = got if seen is None else seen.union(got)
    seen = seen.groupBy("key").agg(F.max("n").alias("n"))
    rare = shingles.join(seen, "key", "left").groupBy("win", "len", "block").agg(
        F.min(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "at", "key")).alias("r"))
    prefix = cut(rare.where("r.n > 0").select("win", F.col("len").alias("size"), "block", F.col("r.at").alias("at"), F.col("r.key").alias("key"), F.split("win", " ").alias("ww")), "op3-prefix")

    rows = None
    for i in range(blocks):
        p = prefix.where(F.col("block") == i).drop("block")
        x = _positions(d, short).join(F.broadcast(p), "key", "left")
        start = (F.col("pos") - F.col("at")).alias("start")
        fits = (start >= 0) & (start + F.col("size") <= F.col("n_words"))
        real = F.col("win").isNotNull() & fits & (F.slice("w", F.when(fits, start + 1).otherwise(1), F.coalesce("size", F.lit(1))) == F.col("ww"))
        last = F.col("pos") == F.col("n_words")
        x = x.where(real | last if i == 0 else real)
        x = x.select("doc_id", "th", "n_words", F.when(~last, start).alias("start"), "size", "win")
        rows = x if rows is None else rows.unionByName(x)
    rows = cut(rows, "op3-rows")
    who = ["doc_id", "th"]
    base = rows.where("start IS NULL").groupBy(*who).agg(F.max("n_words").alias("n_words"), F.count("*").alias("copies"))
    hits = rows.where("start IS NOT NULL").groupBy(*who, "start", "win").agg(F.max("size").alias("size"))
    ends = hits.groupBy(*who, "start").agg((F.col("start") + F.max("size")).alias("end"))
    before = Window.partitionBy(*who).orderBy("start").rowsBetween(Window.unboundedPreceding, -1)
    ends = ends.withColumn("seen", F.coalesce(F.max("end").over(before), F.lit(0)))
    cover = ends.groupBy(*who).agg(F.sum(F.greatest(F.lit(0), F.col("end") - F.greatest("start", "seen"))).alias("n_hit"))
    items = hits.select(*who, "win").distinct().join(windows.select("win", "item_id"), "win").groupBy(*who).agg(F.array_sort(F.collect_set("item_id")).alias("item_ids"))
    found = _meet(cover, items, who)
    out = _meet(base, found, who).withColumn("_", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    drop_cut(shingles, prefix)
    return out.select(
        "doc_id", "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"),
        F.coalesce(F.size("item_ids"), F.lit(0)).cast("long").alias("n_items"),
        F.coalesce("item_ids", F.array().cast("array<string>")).alias("item_ids"),
        (F.coalesce("n_hit", F.lit(0)) > 0).alias("contaminated"), "th",
    )


def _meet(a: DataFrame, b: DataFrame, who: list[str]) -> DataFrame:
    """Left join whose keys may be null."""
    b = b.select(*[F.col(c).alias(f"_{c}") for c in who], *[c for c in b.columns if c not in who])
    on = [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in who]
    return a.join(b, on[0] & on[1], "left").drop(*[f"_{c}" for c in who])


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents without a hit, all their columns unchanged."""
    names = [f"_c{i}" for i in range(len(docs.columns))]
    at = {c: n for n, c in zip(names, docs.columns, strict=True)}
    plain = docs.toDF(*names)
    bad = overlap(plain.select(F.col(at["doc_id"]).alias("doc_id"), F.col(at["text"]).alias("text")), benchmark).where("contaminated").select(F.col("doc_id").alias("_id"), F.col("th").alias("_th")).distinct()
    bad = cut(bad, "op3-bad")
    ok = plain.join(bad, F.col(at["doc_id"]).cast("long").eqNullSafe(F.col("_id")) & (F.xxhash64(F.col(at["text"]).cast("string")) == F.col("_th")), "left_anti")
    return ok.toDF(*docs.columns)


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    out = overlap(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("item_ids", ",").cast("binary"), 256).alias("items_sha256"), "contaminated")


SQL = r"""
WITH low AS (SELECT 'ABCDEFGHIJKLMNOPQRSTUVWXYZ' AS a, 'abcdefghijklmnopqrstuvwxyz' AS b),
d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), a, b), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents, low),
i AS (SELECT CAST(item_id AS VARCHAR) AS item_id, regexp_extract_all(translate(coalesce(text, ''), a, b), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark, low),
il AS (SELECT item_id, w, least(len(w), 10) AS l FROM i WHERE len(w) > 0),
win AS (SELECT DISTINCT item_id, l, array_to_string(w[s:s+l-1], ' ') AS k FROM (SELECT item_id, w, l, unnest(range(1, len(w) - l + 2)) AS s FROM il)),
pos AS (SELECT doc_id, w, l, unnest(range(1, len(w) - l + 2)) AS s FROM d, (SELECT DISTINCT l FROM win) WHERE len(w) >= l),
hit AS (SELECT DISTINCT doc_id, s, win.l, item_id FROM (SELECT doc_id, l, s, array_to_string(w[s:s+l-1], ' ') AS k FROM pos) p JOIN win ON p.k = win.k AND p.l = win.l),
covered AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(s, s + l)) AS p FROM hit) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(covered.n, 0) AS BIGINT) AS n_hit,
       CAST(coalesce(items.n, 0) AS BIGINT) AS n_items, sha256(coalesce(ids, '')) AS items_sha256,
       coalesce(covered.n, 0) > 0 AS contaminated
FROM d LEFT JOIN covered USING (doc_id) LEFT JOIN items USING (doc_id)"""
