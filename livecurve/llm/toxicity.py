"""Toxicity from two class-conditional Kneser-Ney models over words.

Each class (toxic, ordinary) has a bigram model interpolated with its unigram model, which falls back on a
distribution both classes share: how many different words a word follows, in either class.  What the discount
takes from counts goes to the backoff, so each class's probabilities after any word sum to 1.  A count is the
number of training documents with the expression.  Expressions in fewer than ``MIN_DOCS`` documents, and
those whose counts in the two classes a likelihood-ratio test does not tell apart or differ by less than a
factor ``RATIO``, are left to the shared backoff for both classes: rare words then add no noise to the
comparison, and function words no leaning towards a class with another mix of languages.  A document's evidence
is the difference of its two log-likelihoods per word; a logistic curve fitted on training documents that
the counts did not use turns it into a score.

The models are fitted on about ``per_class`` labelled texts of each class (a documented bound, taken by a
hash of the id), of which copies and near copies within a class count once (of those with three equal least
shingle hashes the least id stays, so nothing depends on partitions); all documents are scored whole.
Of pairs only those that the test tells apart reach the driver, of words all in ``MIN_DOCS`` documents or
more, which the backoff needs.

Edge cases: null and empty texts have evidence 0 and get the curve's value there; labels that are null or
name no document are unused; without examples of both classes every score is 0; repeated rows score alike.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop_cut, fold, narrow
from .textbytes import chain, mix, signed, slices, span_hashes, words

MIN_DOCS = 3
DISCOUNT = 0.75
TELLS = 15.0  # least likelihood-ratio statistic (one degree of freedom) of a class-conditional count
RATIO = 3.0
UNIT = 0.02  # evidence per word from which its inverse hyperbolic sine, the curve's input, turns logarithmic


def _tokens(buf: np.ndarray, offs: np.ndarray):
    """Word hashes, the hash of each with its predecessor in the row (0 for a first word), and rows."""
    low, s, e, row, first = words(buf, offs)
    h = span_hashes(low, s, e)
    pair = np.zeros(len(h), np.uint64)
    if len(h) > 1:
        pair[1:] = np.where(row[1:] == row[:-1], chain([h[:-1], h[1:]]), 0)
    return h, pair, row, first


def _expressions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(toxic, word, before, pair, n): n documents of the batch hold the word (before = pair = 0) or pair."""
    for b in batches:
        toxic = b.column("toxic").to_numpy(zero_copy_only=False)
        for at, buf, offs in slices(b.column("text")):
            h, pair, row, _ = _tokens(buf, offs)
            for cls in (0, 1):
                mine = toxic[at + row] == cls
                one = np.unique(np.stack([row[mine].astype(np.uint64), h[mine]]), axis=1)[1]
                w, n = np.unique(one, return_counts=True)
                zero = np.zeros(len(w), np.uint64)
                yield _batch(cls, w, zero, zero, n)
                two = np.flatnonzero(mine & (pair != 0))
                _, i = np.unique(np.stack([row[two].astype(np.uint64), pair[two]]), axis=1, return_index=True)
                two = two[i]
                p, i, n = np.unique(pair[two], return_index=True, return_counts=True)
                yield _batch(cls, h[two][i], h[two - 1][i], p, n)


def _marks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Adds m0..m2: least hashes of a text's three-word shingles; most near copies agree in all of them."""
    for b in batches:
        out = [np.zeros(b.num_rows, np.uint64) for _ in range(3)]
        for at, buf, offs in slices(b.column("text")):
            h, _, row, first = _tokens(buf, offs)
            if not len(h):
                continue
            sh = h if len(h) < 3 else np.concatenate([np.where(row[2:] == row[:-2], chain([h[:-2], h[1:-1], h[2:]]), h[:-2]), h[-2:]])
            full = np.flatnonzero(np.diff(first))
            for i in range(3):
                out[i][at + full] = np.minimum.reduceat(mix(sh + np.uint64(i * 7919 + 1)), first[full])
        for i in range(3):
            b = b.append_column(f"m{i}", pa.array(signed(out[i])))
        yield b


def _batch(cls: int, w, before, pair, n) -> pa.RecordBatch:
    cols = [pa.array(np.full(len(w), cls, np.int32)), *[pa.array(signed(x.astype(np.uint64))) for x in (w, before, pair)], pa.array(n.astype(np.int64))]
    return pa.RecordBatch.from_arrays(cols, names=["toxic", "word", "before", "pair", "n"])


def _table(df: DataFrame) -> dict[str, np.ndarray]:
    t = df.toArrow()
    return {c: t.column(c).to_numpy() for c in t.column_names}


def _tells(n0: np.ndarray, n1: np.ndarray, docs0: int, docs1: int) -> np.ndarray:
    """Whether the document rates of the two classes differ: by twice the log-likelihood ratio of separate
    against equal rates, and by their ratio."""
    n0, n1 = n0.astype(float), n1.astype(float)

    def fit(k, n, p):
        p = np.clip(p, 1e-12, 1 - 1e-12)
        return k * np.log(p) + (n - k) * np.log(1 - p)

    both = (n0 + n1) / (docs0 + docs1)
    test = 2 * (fit(n0, docs0, n0 / docs0) + fit(n1, docs1, n1 / docs1) - fit(n0, docs0, both) - fit(n1, docs1, both))
    ratio = ((n1 + 0.5) / docs1) / ((n0 + 0.5) / docs0)
    return (test >= TELLS) & (np.maximum(ratio, 1 / ratio) >= RATIO)


class Model:
    """Sorted lookup tables; made on the driver, used by every task."""

    def __init__(self, uni: dict, bi: dict, ctx: dict, docs: tuple[int, int]):
        keep = _tells(bi["n0"], bi["n1"], *docs)
        bi = {k: v[keep] for k, v in bi.items()}
        alone = ~_tells(uni["n0"], uni["n1"], *docs)
        order = np.argsort(uni["word"].view(np.uint64))
        self.word = uni["word"].view(np.uint64)[order]
        shared = (uni["follows"][order] + 0.5) / (uni["follows"].sum() + 0.5 * (len(order) + 1))
        none = 0.5 / (uni["follows"].sum() + 0.5 * (len(order) + 1))  # shared and none sum to 1
        own = [np.where(alone[order], 0.0, np.maximum(n - DISCOUNT, 0) / max(1.0, n.sum())) for n in (uni[c][order].astype(float) for c in ("n0", "n1"))]
        self.p = [x + (1 - x.sum()) * shared for x in own]  # what discounts and untold words leave goes to the shared backoff
        self.p_none = [(1 - x.sum()) * none for x in own]
        order = np.argsort(bi["pair"].view(np.uint64))
        self.pair = bi["pair"].view(np.uint64)[order]
        corder = np.argsort(ctx["before"].view(np.uint64))
        self.before = ctx["before"].view(np.uint64)[corder]
        at = np.searchsorted(self.before, bi["before"].view(np.uint64)[order])
        self.disc, totals = [], []
        for c in ("n0", "n1"):
            totals.append(np.maximum(1.0, ctx[c][corder].astype(float)))
            self.disc.append(np.maximum(bi[c][order].astype(float) - DISCOUNT, 0) / totals[-1][at])
        self.back = [1 - np.bincount(at, d, minlength=len(corder)) for d in self.disc]
        self.slope, self.shift = 0.0, -np.inf

    def evidence(self, buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
        n = len(offs) - 1
        h, pair, row, first = _tokens(buf, offs)
        if not len(h):
            return np.zeros(n)
        find = lambda table, x: (i := np.minimum(np.searchsorted(table, x), len(table) - 1), table[i] == x)
        (iw, is_w), before = find(self.word, h), np.concatenate([[np.uint64(0)], h[:-1]])
        logs = []
        if len(self.pair):
            (ip, is_p), (ic, is_c) = find(self.pair, pair), find(self.before, before)
            is_c &= pair != 0
        for c in (0, 1):
            p = np.where(is_w, self.p[c][iw], self.p_none[c])
            if len(self.pair):
                p = np.where(is_c, self.back[c][ic], 1.0) * p + np.where(is_p, self.disc[c][ip], 0.0)
            logs.append(np.log(p))
        return np.arcsinh(np.bincount(row, logs[1] - logs[0], minlength=n) / np.maximum(1, np.diff(first)) / UNIT)

    def score(self, column: pa.Array) -> np.ndarray:
        return 1 / (1 + np.exp(np.clip(-(self.slope * self.evidences(column) + self.shift), -700, 700)))

    def evidences(self, column: pa.Array) -> np.ndarray:
        parts = [self.evidence(buf, offs) for _, buf, offs in slices(column)]
        return np.concatenate(parts) if parts else np.zeros(0)

    def calibrate(self, x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> None:
        """Weighted logistic regression by Newton steps, with a weak ridge."""
        scale = max(1e-9, float(np.std(x)))
        a = np.stack([x / scale, np.ones(len(x))], axis=1)
        b = np.zeros(2)
        for _ in range(50):
            p = 1 / (1 + np.exp(-np.clip(a @ b, -30, 30)))
            g = a.T @ (weight * (y - p)) - 1e-2 * b
            step = np.linalg.solve((a * (weight * p * (1 - p))[:, None]).T @ a + 1e-2 * np.eye(2), g)
            b += np.clip(step, -5, 5)
            if np.abs(step).max() < 1e-8:
                break
        self.slope, self.shift = float(b[0] / scale), float(b[1])


def fit(docs: DataFrame, labels: DataFrame, per_class: int = 4000) -> Model | None:
    """From documents (doc_id, text) and labels (doc_id, toxic) of the training folds."""
    lab = narrow(labels, doc_id="long", toxic="int").where("doc_id IS NOT NULL AND toxic IN (0, 1)")
    lab = lab.groupBy("doc_id").agg(F.max("toxic").alias("toxic")).where(fold("doc_id", 5) != 0)
    sizes = {r["toxic"]: r["n"] for r in lab.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    if len(sizes) < 2:
        return None
    share = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) / F.lit(float(1 << 20))
    lab = lab.where(share < F.when(F.col("toxic") == 1, per_class / sizes[1]).otherwise(per_class / sizes[0]))
    d = narrow(docs, doc_id="long", text="string").where("text IS NOT NULL")
    sample = d.join(F.broadcast(lab), "doc_id").mapInArrow(_marks, "doc_id long, text string, toxic int, m0 long, m1 long, m2 long")
    sample = sample.groupBy("toxic", "m0", "m1", "m2").agg(F.min(F.struct("doc_id", "text")).alias("d"))
    sample = cut(sample.select("d.doc_id", "d.text", "toxic"), "op4-sample")
    check = fold("doc_id", 5) == 1
    counted = cut(sample.where(~check).select("text", "toxic").mapInArrow(_expressions, "toxic int, word long, before long, pair long, n long").groupBy("word", "before", "pair").agg(
        *[F.sum(F.when(F.col("toxic") == c, F.col("n")).otherwise(0)).alias(f"n{c}") for c in (0, 1)]), "op4-counts")
    pairs, single = counted.where("pair <> 0"), counted.where("pair = 0")
    follows = pairs.groupBy("word").agg(F.count("*").alias("follows"))
    held = dict(sample.where(~check).groupBy("toxic").count().collect())
    sizes_held = (max(1, held.get(0, 0)), max(1, held.get(1, 0)))
    common = lambda df: df.where(f"n0 + n1 >= {MIN_DOCS}")

    def telling(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array(_tells(b.column("n0").to_numpy(), b.column("n1").to_numpy(), *sizes_held)))

    uni = _table(common(single.join(follows, "word", "left").select("word", "n0", "n1", F.coalesce("follows", F.lit(0)).alias("follows"))))
    bi = _table(common(pairs).select("before", "pair", "n0", "n1").mapInArrow(telling, "before long, pair long, n0 long, n1 long"))
    heads = F.broadcast(pairs.sparkSession.createDataFrame([(int(x),) for x in np.unique(bi["before"])], "before long"))
    ctx = _table(pairs.join(heads, "before").groupBy("before").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1")))
    if not len(uni["word"]):
        return None
    model = Model(uni, bi, ctx, sizes_held)
    shared = d.sparkSession.sparkContext.broadcast(model)

    def weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(shared.value.evidences(b.column("text"))), b.column("toxic")], names=["x", "y"])

    weighed = lambda of: _table(sample.where(of).select("text", "toxic").mapInArrow(weigh, "x double, y int"))
    cal = weighed(check)
    if len(set(cal["y"])) < 2:  # too few documents for a fold apart
        cal = weighed(~check)
    drop_cut(sample, counted)
    if len(set(cal["y"])) < 2:
        return None
    order = np.lexsort((cal["y"], cal["x"]))  # sums do not depend on how rows were dealt
    cal = {k: v[order] for k, v in cal.items()}
    y = cal["y"].astype(float)
    weight = np.where(y == 1, sizes[1] / y.sum(), sizes[0] / (1 - y).sum())
    model.calibrate(cal["x"].astype(float), y, weight / weight.mean())
    return model


def score(docs: DataFrame, model: Model | None) -> DataFrame:
    """(doc_id, score, predicted), one row per document row."""
    d = narrow(docs, doc_id="long", text="string")
    shared = d.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in batches:
            p = m.score(b.column("text")) if m is not None else np.zeros(b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(p), pa.array((p >= 0.5).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return d.mapInArrow(run, "doc_id long, score double, predicted int")


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    docs = table(spark, sf_dir, "documents")
    out = score(docs, fit(docs, table(spark, sf_dir, "labels")))
    return out.select("doc_id", (fold("doc_id", 5) == 0).alias("held_out"), "score", "predicted")
