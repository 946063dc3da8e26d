"""URL filtering by listed rules and, beyond them, a path-template tree per host.

A path is a walk down its host's tree, by all of its segments.  Segments that vary (numbers, long identifiers,
and any level of a node with more than ``BRANCHES`` different children) become wildcards, so a host has few
templates however many pages.  Labelled pages (here: those a rule decides) are counted where they end.  From the
deepest level up to the host, a branch is merged with its parent unless a chi-square test tells its share of
blocked pages from that of all its siblings; one without labelled pages always is.  A parent's pool is its own
pages and its merged branches, and a merged branch is judged by its parent's.  A template is rejected when the
smoothed share of blocked pages in the pool it is judged by, drawn towards the share over all hosts by ``PRIOR``
pseudo-counts, reaches ``PURITY``; one whose pool holds no labelled page is not, whatever other hosts have.

All counting is by partial aggregation over (host, template), so a host with a third of the pages is no
bottleneck.  There are a few small jobs for each level down to the deepest path.

Edge cases: a null URL or one without ``://`` has an empty host and path and is allowed unless its template
is rejected; repeated rows are judged alike; empty tables give no rows; further columns are ignored.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, narrow

#: Fixed values: (verdict, host, path).
RULES = (
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
)
BRANCHES = 64
PRIOR = 5.0
PURITY = 0.8
CHI_SQUARE = 6.63  # 1 % level, one degree of freedom


def host_and_path(url: Column) -> tuple[Column, Column]:
    low = F.translate(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), string.ascii_uppercase, string.ascii_lowercase)
    return F.coalesce(low, F.lit("")), F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def matched(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, its verdict) of the longest rule that fits; null where none does."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for v, h, p in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == h) | F.endswith(host, F.lit(f".{h}"))) & F.startswith(path, F.lit(p))
        rule, verdict = F.when(fits, F.lit(h + p)).otherwise(rule), F.when(fits, F.lit(v)).otherwise(verdict)
    return rule, verdict


def _segment(seg: Column) -> Column:
    """Wildcards for segments that vary by their form."""
    s = F.regexp_replace(seg, r"\d+", "<n>")
    return F.when(F.length(seg) > 40, F.lit("<long>")).when(F.regexp_like(seg, F.lit(r"^[0-9a-fA-F-]{16,}$")), F.lit("<id>")).otherwise(s)


def templates(urls: DataFrame) -> DataFrame:
    """(host, form, template, n_block, n_allow, merged, purity, reject) from rows (host, path, label): a row per
    form of path.  ``label`` is block, allow or null; the counts are a template's own and its merged branches'."""
    sums = [F.sum(c).alias(c) for c in ("n_block", "n_allow")]
    nodes = forms(urls).groupBy("host", "form").agg(*[F.sum(F.when(F.col("label") == v, 1).otherwise(0)).alias(f"n_{v}") for v in ("block", "allow")])
    nodes = cut(nodes, "op9-forms")
    total = nodes.agg(F.sum("n_block").alias("b"), F.sum("n_allow").alias("a"), F.max(F.size("form")).alias("depth")).first()
    depth, prior = total["depth"] or 0, (total["b"] or 0) / max(1, (total["b"] or 0) + (total["a"] or 0))
    out = nodes.withColumn("node", F.array().cast("array<string>"))
    for i in range(depth):
        more, seg = F.size("form") > i, F.get("form", F.lit(i))
        wide = out.where(more).select("host", "node", seg.alias("s")).distinct().groupBy("host", "node").agg(F.count("*").alias("width"))
        wide = cut(wide.where(F.col("width") > BRANCHES).select("host", "node", F.lit(True).alias("wild")), "op9-wide")
        out = out.withColumn("wild", F.lit(False)) if wide.isEmpty() else out.join(wide, ["host", "node"], "left")
        seg = F.when(F.col("wild") & (seg != ""), F.lit("*")).otherwise(seg)
        out = out.withColumn("node", F.when(more, F.concat("node", F.array(seg))).otherwise(F.col("node"))).drop("wild")
    out = cut(out.select("host", "form", "node", "n_block", "n_allow"), "op9-nodes")
    own = out.groupBy("host", "node").agg(*sums)
    up = F.slice("node", F.lit(1), F.size("node") - 1)
    stats, pushed = {}, None
    for i in range(depth, -1, -1):
        here = own.where(F.size("node") == i)
        pool = (here if pushed is None else here.union(pushed)).groupBy("host", "node").agg(*sums)
        pool = cut(_against_siblings(pool.withColumn("up", up), own.where(F.size("node") == i - 1)) if i else pool.withColumn("merged", F.lit(False)), "op9-pool")
        stats[i], kept = pool, F.when(F.col("merged"), 1).otherwise(0)
        pushed = pool.select("host", up.alias("node"), (F.col("n_block") * kept).alias("n_block"), (F.col("n_allow") * kept).alias("n_allow")) if i else None
    above = stats[0].select("*", F.col("n_block").alias("b"), F.col("n_allow").alias("a"))
    judged = above
    for i in range(1, depth + 1):
        over = above.select("host", F.col("node").alias("up"), F.col("b").alias("up_b"), F.col("a").alias("up_a"))
        pick = lambda k, n: F.when(F.col("merged"), F.col(f"up_{k}")).otherwise(F.col(n)).alias(k)
        x = stats[i].withColumn("up", up).join(over, ["host", "up"])
        above = cut(x.select("host", "node", "n_block", "n_allow", "merged", pick("b", "n_block"), pick("a", "n_allow")), "op9-judged")
        judged = judged.union(above)
    purity = (F.col("b") + PRIOR * prior) / (F.col("b") + F.col("a") + PRIOR)
    judged = judged.withColumn("purity", purity).withColumn("reject", (F.col("b") + F.col("a") > 0) & (F.col("purity") >= PURITY))
    judged = judged.withColumn("template", F.concat(F.lit("/"), F.concat_ws("/", "node")))
    return out.select("host", "form", "node").join(judged, ["host", "node"]).select("host", "form", "template", "n_block", "n_allow", "merged", "purity", "reject")


def _against_siblings(pool: DataFrame, parents: DataFrame) -> DataFrame:
    """(host, node, n_block, n_allow, merged) from a level's pools and the own counts of the level above."""
    whole = pool.select("host", "up", "n_block", "n_allow").union(parents.select("host", F.col("node").alias("up"), "n_block", "n_allow"))
    whole = whole.groupBy("host", "up").agg(F.sum("n_block").alias("all_block"), F.sum("n_allow").alias("all_allow"))
    own, n = F.col("n_block") + F.col("n_allow"), F.col("all_block") + F.col("all_allow")
    rest_b, rest_a = F.col("all_block") - F.col("n_block"), F.col("all_allow") - F.col("n_allow")
    odds = F.col("n_block").cast("double") * rest_a - F.col("n_allow").cast("double") * rest_b
    bottom = own.cast("double") * (rest_b + rest_a) * F.col("all_block") * F.col("all_allow")
    chi = F.when(bottom > 0, n * F.pow(odds, 2) / bottom).otherwise(F.lit(0.0))
    return pool.join(whole, ["host", "up"]).select("host", "node", "n_block", "n_allow", (chi < CHI_SQUARE).alias("merged"))


def forms(urls: DataFrame) -> DataFrame:
    """``urls`` with ``form``, the segments of ``path`` generalised by their form, without empty ones at the end."""
    bare = F.regexp_replace(F.regexp_replace("path", "^/", ""), "/+$", "")
    return urls.select("*", F.when(bare == "", F.array().cast("array<string>")).otherwise(F.transform(F.split(bare, "/", -1), _segment)).alias("form"))


def judge(pages: DataFrame, rules=RULES) -> DataFrame:
    """(page_id, host, path, rule, verdict, template, purity), one row per page row."""
    d = narrow(pages, page_id="long", url="string")
    host, path = host_and_path(F.col("url"))
    d = d.select("page_id", host.alias("host"), path.alias("path"))
    rule, decided = matched(F.col("host"), F.col("path"), rules)
    d = d.withColumn("rule", rule).withColumn("label", decided)
    tree = templates(d.select("host", "path", "label"))
    out = forms(d).join(tree.select("host", "form", "template", "purity", "reject"), ["host", "form"], "left")
    own = F.when(F.col("reject"), F.lit("block")).otherwise(F.lit("allow"))
    return out.select("page_id", "host", "path", "rule", F.coalesce("label", own).alias("verdict"), "template", "purity")


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return judge(table(spark, sf_dir, "pages"))
