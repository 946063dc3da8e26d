"""Language-model scoring: a hashed maximum-entropy model over the corpus's own counts.

Counting.  One pass turns texts into sparse blobs: for each bucket of word hashes, the words of some
megabytes of text, their training counts, and which documents hold them how often.  A bucket's task reads
the counts of all blobs first, then streams the document parts past them, so it needs memory for its share
of the vocabulary only.  It returns each document's partial sums; base scores are exact over the whole
vocabulary, and what is gathered grows with the corpus.

Model.  A class is predicted by a softmax over hashed features of the history: the last word, the ones before it
(skips), and the last two together.  In all classes but one the word follows by a second softmax; these hold the
``WORDS`` most frequent words and the end mark.  The remaining class is factored further, over the whole counted
vocabulary: ``DEPTH`` two-way steps lead to one of 2^DEPTH sub-classes, each step a logistic over the words
before, hashed together with the step's node.  The first steps follow a word's last two letters, the others its
hash.  Inside a sub-class words have their shares of the training counts, and words never seen one share of
0.1 in each.  In the class features words beyond the frequent ones count by a hash of their last two letters.
``WORDS``, ``DEPTH`` and ``ROUNDS`` are parameters of the model and do not depend on the input.

Training starts from the unigram model; every round, each task makes AdaGrad steps over its own training
documents and sends its weight changes, which are averaged by how often (in sub-class steps: how strongly) a
weight was touched.  Each training document is used in one round.  Which documents share a task follows from how
the input is split, so scores differ slightly between layouts.

Edge cases: null and empty texts are an end mark alone; repeated rows are scored alike; a null doc_id counts
as the empty text when folds are made; with no training tokens all counts are 0; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop_cut, fold, narrow
from .textbytes import chain, lean, mix, signed, slices, span_hashes, words

BUCKETS = 24
BATCH_TOKENS = 2_000_000
WORDS = 511
CLASSES = 24  # the first holds all words outside the model's vocabulary
WIDTH = -(-(WORDS + 1) // (CLASSES - 1))
SUFFIXES = 1023
SYMBOLS = WORDS + 2 + SUFFIXES
CLASS_ROWS, INNER_ROWS = 1 << 13, 1 << 14
DEPTH, TREE_BITS, SKIP_DEPTH = 12, 19, 4  # steps to a sub-class, bits of their weights, steps that see the word before the last too
CHUNK_ROWS = (1 << 11, 1 << 11, 1 << 16)
ROUNDS = 2
RATE = 0.15
STEP_TOKENS = 8192



def word_ids(low: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """64 bits a word: 8 from its last two letters, then 56 of its hash."""
    h = span_hashes(low, s, e)
    if not len(h):
        return h
    tail = low[e - 1].astype(np.uint64) + np.uint64(256) * np.where(e - s > 1, low[np.maximum(e - 2, 0)], 0).astype(np.uint64)
    return (mix(tail) >> np.uint64(56) << np.uint64(56)) | (h >> np.uint64(8))


# ---- counts ----------------------------------------------------------------------------------------


def _zip(*arrays: np.ndarray) -> bytes:
    raw = b"".join(a.tobytes() for a in arrays)
    return len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def _unzip(b: bytes) -> bytes:
    return pa.decompress(b[8:], int.from_bytes(b[:8], "little"), codec="zstd", asbytes=True)


_COUNTED = "bucket int, kind int, n int, m int, blob binary, doc_id long, th long, n_tokens long, train boolean"


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of kind 0 (words, training counts) and 1 (words, postings) for each bucket, and kind 2, one for
    each document."""
    schema = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("n", pa.int32()), ("m", pa.int32()), ("blob", pa.binary()), ("doc_id", pa.int64()), ("th", pa.int64()), ("n_tokens", pa.int64()), ("train", pa.bool_())])

    def flush(h, doc, ids, ths, train):
        h, doc = np.concatenate(h), np.concatenate(doc)
        ids, ths, train = np.concatenate(ids), np.concatenate(ths), np.concatenate(train)
        order = np.argsort(h, kind="stable")  # documents stay in order within a word
        h, doc = h[order], doc[order]
        new = np.ones(len(h), bool)
        new[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
        at = np.flatnonzero(new)
        tf = np.diff(np.concatenate([at, [len(h)]])).astype(np.int32)
        h, doc = h[at], doc[at]
        word = np.ones(len(h), bool)
        word[1:] = h[1:] != h[:-1]
        wat = np.flatnonzero(word)
        uniq, runs = h[wat], np.diff(np.concatenate([wat, [len(h)]])).astype(np.int32)
        inside = np.add.reduceat(np.where(train[doc], tf, 0), wat).astype(np.int64) if len(wat) else np.zeros(0, np.int64)
        bucket = (uniq >> np.uint64(40)) % np.uint64(BUCKETS)
        pbucket = np.repeat(bucket, runs)
        rows = []
        for b in range(BUCKETS):
            w, p = bucket == b, pbucket == b
            if not w.any():
                continue
            seen = w & (inside > 0)
            rows.append((b, 0, int(seen.sum()), 0, _zip(uniq[seen], inside[seen])))
            d = doc[p]
            used, local = np.unique(d, return_inverse=True)
            rows.append((b, 1, int(w.sum()), int(p.sum()), _zip(uniq[w], runs[w], local.astype(np.int32), tf[p], ids[used], ths[used])))
        nul = [None] * len(rows)
        yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip([*zip(*rows, strict=True), nul, nul, nul, nul], schema, strict=True)], schema=schema) if rows else pa.RecordBatch.from_pylist([], schema=schema)

    h, doc, ids, ths, train, n_docs, size = [], [], [], [], [], 0, 0
    for b in batches:
        d_id = b.column("doc_id").fill_null(-(2**63)).to_numpy()
        d_th, d_train = b.column("th").to_numpy(), b.column("train").to_numpy(zero_copy_only=False)
        n_tokens = np.ones(b.num_rows, np.int64)
        for at, buf, offs in slices(b.column("text")):
            low, s, e, row, first = words(buf, offs)
            rows = slice(at, at + len(offs) - 1)
            n_tokens[rows] += np.diff(first)
            h.append(word_ids(low, s, e))
            doc.append((row + n_docs).astype(np.int32))
            ids.append(d_id[rows])
            ths.append(d_th[rows])
            train.append(d_train[rows])
            n_docs, size = n_docs + len(offs) - 1, size + len(s)
            if size >= BATCH_TOKENS:
                yield from flush(h, doc, ids, ths, train)
                h, doc, ids, ths, train, n_docs, size = [], [], [], [], [], 0, 0
        k = b.num_rows
        yield pa.RecordBatch.from_arrays([pa.nulls(k, pa.int32()), pa.array(np.full(k, 2, np.int32)), pa.nulls(k, pa.int32()), pa.nulls(k, pa.int32()), pa.nulls(k, pa.binary()), b.column("doc_id"), b.column("th"), pa.array(n_tokens), b.column("train")], schema=schema)
    if size:
        yield from flush(h, doc, ids, ths, train)


def _total(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    w, c = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
    u, inv = np.unique(w, return_inverse=True)
    return u, np.bincount(inv, c, minlength=len(u)).astype(np.int64)


_PARTS = "kind int, doc_id long, th long, part double, known long, word long, count long"


def _weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Over blobs sorted by (bucket, kind): kind 1, partial sums of documents; kind 3, a bucket's training
    tokens and words (part, known); kind 4, its most frequent words; kind 5, its weight in a sub-class (word)."""
    names = [x.split()[0] for x in _PARTS.split(", ")]
    bucket, parts, held, table = None, [], 0, None

    def settle():
        nonlocal table
        table = _total(parts) if parts else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
        u, c = table
        top = np.argsort(-c, kind="stable")[:WORDS]
        k = len(top) + 1
        yield pa.RecordBatch.from_arrays([
            pa.array(np.r_[[3], np.full(k - 1, 4)].astype(np.int32)), pa.nulls(k, pa.int64()), pa.nulls(k, pa.int64()), pa.array(np.r_[[float(c.sum())], np.zeros(k - 1)]),
            pa.array(np.r_[[len(u)], np.zeros(k - 1)].astype(np.int64)), pa.array(np.r_[[0], signed(u[top])].astype(np.int64)), pa.array(np.r_[[0], c[top]].astype(np.int64))], names=names)
        leaf, inverse = np.unique(u >> np.uint64(64 - DEPTH), return_inverse=True)
        k, none = len(leaf), pa.nulls(len(leaf), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(np.full(k, 5, np.int32)), none, none, pa.array(np.bincount(inverse, c + 0.1, minlength=k).astype(float)), none, pa.array(leaf.astype(np.int64)), none], names=names)

    for b in batches:
        for bk, kind, n, m, blob in zip(*(b.column(x).to_pylist() for x in ("bucket", "kind", "n", "m")), b.column("blob"), strict=True):
            if bk != bucket:
                if bucket is not None and table is None:
                    yield from settle()
                bucket, parts, held, table = bk, [], 0, None
            raw = _unzip(blob.as_py())
            if kind == 0:
                parts.append((np.frombuffer(raw, np.uint64, n), np.frombuffer(raw, np.int64, n, 8 * n)))
                held += n
                if held > 2_000_000 and held > 4 * len(parts[0][0]):
                    parts = [_total(parts)]
                    held = len(parts[0][0])
                continue
            if table is None:
                yield from settle()
            u, c = table
            w, runs = np.frombuffer(raw, np.uint64, n), np.frombuffer(raw, np.int32, n, 8 * n)
            at = 12 * n
            doc, tf = np.frombuffer(raw, np.int32, m, at), np.frombuffer(raw, np.int32, m, at + 4 * m)
            rest = np.frombuffer(raw, np.int64, -1, at + 8 * m)
            k = len(rest) // 2
            i = np.minimum(np.searchsorted(u, w), max(0, len(u) - 1))
            count = np.where(u[i] == w, c[i], 0) if len(u) else np.zeros(n, np.int64)
            each = np.repeat(count, runs)
            part = np.bincount(doc, tf * np.log10(each + 0.1), minlength=k).astype(float)
            known = np.bincount(doc, np.where(each > 0, tf, 0), minlength=k).astype(np.int64)
            ids = pa.array(rest[:k], mask=rest[:k] == -(2**63))
            yield pa.RecordBatch.from_arrays([pa.array(np.ones(k, np.int32)), ids, pa.array(rest[k:]), pa.array(part), pa.array(known), pa.nulls(k, pa.int64()), pa.nulls(k, pa.int64())], names=names)
    if bucket is not None and table is None:
        yield from settle()


# ---- model -----------------------------------------------------------------------------------------


def _softmax(x: np.ndarray, top: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Logits moved by ``top`` and cut off where the exponential would overflow, their exponentials, and the sums of
    those: log probabilities are the first without the logarithm of the last.  Sums are products with ones, which
    for few columns is much faster than a reduction."""
    x = np.minimum(x - np.float32(top), np.float32(60))
    e = np.exp(x)
    return x, e, e @ np.ones(e.shape[1], np.float32)


class Model:
    def __init__(self, top: list[tuple[int, int]], ends: int, leaves: np.ndarray):
        """top: (word id, count), most frequent first; ends: end marks; leaves: weights of the sub-classes."""
        self.words = np.array([w for w, _ in top], np.int64).view(np.uint64) if top else np.zeros(0, np.uint64)
        counts = np.array([c for _, c in top] + [ends], float)
        order = np.argsort(self.words)
        self.words, self.rank = self.words[order], order
        self.logs = np.log10(counts + 0.1)
        ids = np.arange(len(counts))
        self.cls, self.slot = 1 + ids // WIDTH, ids % WIDTH
        self.inner_bias = np.full((CLASSES, WIDTH), -1e30, np.float32)
        self.inner_bias[self.cls, self.slot] = np.log(counts + 0.1)
        mass = np.bincount(self.cls, counts + 0.1, minlength=CLASSES)
        mass[0] = leaves.sum()
        self.bias = np.where(mass > 0, np.log(np.maximum(mass, 1e-9)), -1e30).astype(np.float32)
        self.outer, self.inner, self.tree = np.zeros((CLASS_ROWS, CLASSES), np.float32), np.zeros((INNER_ROWS, WIDTH), np.float32), np.zeros((1 << TREE_BITS, 1), np.float32)
        self.leaf_logs, self.prior = np.log10(leaves), np.zeros(1 << DEPTH, np.float32)  # node j of step k is (1 << k) + j
        for k in range(DEPTH - 1, -1, -1):
            left, right = leaves[::2], leaves[1::2]
            self.prior[1 << k : 2 << k] = np.log(right) - np.log(left)
            leaves = left + right

    @property
    def tables(self) -> list[np.ndarray]:
        return [self.outer, self.inner, self.tree]

    def tokens(self, buf: np.ndarray, offs: np.ndarray):
        """(symbol, rank or -1, document, word id) of the tokens of a slice, end marks in place."""
        low, s, e, row, _ = words(buf, offs)
        h, n_docs = word_ids(low, s, e), len(offs) - 1
        ident = np.full(len(h), -1)
        if len(self.words):
            i = np.minimum(np.searchsorted(self.words, h), len(self.words) - 1)
            ident = np.where(self.words[i] == h, self.rank[i], -1)
        tail = low[e - 1].astype(np.int64) + 256 * np.where(e - s > 1, low[np.maximum(e - 2, 0)], 0).astype(np.int64) if len(h) else ident
        sym = np.where(ident >= 0, 1 + ident, WORDS + 2 + (tail * 40503 >> 4) % SUFFIXES)
        at = np.arange(len(h)) + row
        n = len(h) + n_docs
        ends = np.cumsum(np.bincount(row, minlength=n_docs) + 1) - 1
        symbol, idents, doc, word = np.zeros(n, np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64), np.zeros(n, np.uint64)
        symbol[at], idents[at], doc[at], word[at] = sym, ident, row, h
        symbol[ends], idents[ends], doc[ends] = 0, len(self.logs) - 1, np.arange(n_docs)
        return symbol, idents, doc, word

    @staticmethod
    def history(symbol: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, ...]:
        """The symbols one, two and three back (0 before the first)."""
        out = []
        for k in (1, 2, 3):
            x = np.zeros(len(symbol), symbol.dtype)
            if len(symbol) > k:
                x[k:] = np.where(doc[k:] == doc[:-k], symbol[:-k], 0)
            out.append(x)
        return tuple(out)

    @staticmethod
    def rows(u: np.ndarray, v: np.ndarray, x: np.ndarray) -> list[np.ndarray]:
        free = CLASS_ROWS - 3 * SYMBOLS
        return [u, SYMBOLS + v, 2 * SYMBOLS + x, 3 * SYMBOLS + ((u * 0x9E3779B1 + v * 0x85EBCA77) >> 7) % free]

    @staticmethod
    def inner_rows(u: np.ndarray, v: np.ndarray, cls: np.ndarray) -> list[np.ndarray]:
        return [((u * 0x9E3779B1 + cls * 0xC2B2AE35) >> 7) % (INNER_ROWS // 2), INNER_ROWS // 2 + ((v * 0x85EBCA77 + cls * 0xC2B2AE35) >> 7) % (INNER_ROWS // 2)]

    def path(self, word: np.ndarray, one: np.ndarray, two: np.ndarray, learn=None) -> np.ndarray:
        """Natural-log probability of the words' sub-classes, after the words one and two back."""
        code, k = (word >> np.uint64(64 - DEPTH)).astype(np.int64), np.arange(DEPTH)[:, None]
        node = (1 << k) + (code >> (DEPTH - k))
        bit = (code >> (DEPTH - 1 - k)) & 1
        place = node.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        shift = np.uint64(64 - TREE_BITS)
        near = ((place ^ one) * np.uint64(0xD6E8FEB86659FD93) >> shift).astype(np.int64)
        far = ((place[:SKIP_DEPTH] + two) * np.uint64(0xBF58476D1CE4E5B9) >> shift).astype(np.int64)
        tree = self.tree[:, 0]
        z = self.prior[node] + tree[near]
        z[:SKIP_DEPTH] += tree[far]
        p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
        if learn is not None:
            g = p - bit.astype(np.float32)
            learn.steps(np.concatenate([near.ravel(), far.ravel()]), np.concatenate([g.ravel(), g[:SKIP_DEPTH].ravel()]))
            return np.zeros(1)
        return np.log(np.where(bit == 1, p, 1 - p)).sum(axis=0, dtype=float)

    def run(self, symbol, ident, doc, word, learn=None):
        """Natural-log probability of each token (of its sub-class, for words that are in none of the others); only
        steps of ``learn``, if that is given."""
        u, v, x = self.history(symbol, doc)
        one, two, _ = self.history(word, doc)
        out = np.zeros(len(symbol))
        cls = np.where(ident >= 0, self.cls[ident], 0)
        for a in range(0, len(symbol), STEP_TOKENS):
            z = slice(a, a + STEP_TOKENS)
            rows, c = self.rows(u[z], v[z], x[z]), cls[z]
            logits = self.outer[rows[0]]
            for r in rows[1:]:
                logits = logits + self.outer[r]
            logits, e, total = _softmax(logits + self.bias, self.bias.max())
            n = np.arange(len(c))
            if learn is None:
                out[z] = logits[n, c] - np.log(total)
            inside = np.flatnonzero(c)
            ci, w = c[inside], self.slot[ident[z][inside]]
            irows = self.inner_rows(u[z][inside], v[z][inside], ci)
            ilogits, ie, itotal = _softmax(self.inner[irows[0]] + self.inner[irows[1]] + self.inner_bias[ci], self.inner_bias.max())
            if learn is None:
                out[a + inside] += ilogits[np.arange(len(ci)), w] - np.log(itotal)
            other = np.flatnonzero(c == 0)
            if len(other):
                out[a + other] += self.path(word[z][other], one[z][other], two[z][other], learn)
            if learn is not None:
                g = e / total[:, None]
                g[n, c] -= 1
                for r in rows:
                    learn(0, r, g)
                g = ie / itotal[:, None]
                g[np.arange(len(ci)), w] -= 1
                for r in irows:
                    learn(1, r, g)
        return out

    def score(self, buf: np.ndarray, offs: np.ndarray):
        """Per document: log10 probability without the shares in sub-classes, and what those shares are of: the sum
        of log10(count + 0.1) of the frequent words and of log10 of the others' sub-classes."""
        n = len(offs) - 1
        symbol, ident, doc, word = self.tokens(buf, offs)
        p = self.run(symbol, ident, doc, word) / np.log(10)
        top, rest = (ident >= 0) & (symbol != 0), ident < 0
        of = np.bincount(doc[top], self.logs[ident[top]], minlength=n) + np.bincount(doc[rest], self.leaf_logs[(word[rest] >> np.uint64(64 - DEPTH)).astype(np.int64)], minlength=n)
        return np.bincount(doc, p, minlength=n).astype(float), of.astype(float)


class _Learner:
    """AdaGrad by row; ``times`` counts the tokens that touched a row."""

    def __init__(self, model: Model):
        self.tables = model.tables
        self.square = [np.full(len(t), 1e-2, np.float32) for t in self.tables]
        self.times = [np.zeros(len(t), np.float32) for t in self.tables]

    def __call__(self, which: int, rows: np.ndarray, grad: np.ndarray) -> None:
        if not len(rows):
            return
        order = np.argsort(rows.astype(np.uint16), kind="stable")  # a radix sort; tables have at most 2^16 rows
        r = rows[order]
        at = np.flatnonzero(np.concatenate([[True], r[1:] != r[:-1]]))
        r, g = r[at], np.add.reduceat(grad[order], at, axis=0)
        k = np.diff(np.concatenate([at, [len(order)]]))
        g = g / np.sqrt(k)[:, None].astype(np.float32)
        self.square[which][r] += (g * g).sum(axis=1)
        self.times[which][r] += k
        self.tables[which][r] -= (RATE * g / np.sqrt(self.square[which][r])[:, None]).astype(np.float32)

    def steps(self, at: np.ndarray, grad: np.ndarray) -> None:
        """Single weights of the sub-class steps; their squared gradients also say how strongly they were touched."""
        np.add.at(self.times[2], at, grad * grad)
        np.subtract.at(self.tables[2][:, 0], at, (RATE * grad / np.sqrt(1e-2 + self.times[2][at])).astype(np.float32))


def _packed(times: np.ndarray, change: np.ndarray) -> bytes:
    """The touched rows of a part of a table, so a small task sends little."""
    at = np.flatnonzero(times > 0)
    return _zip(np.array([len(at)], np.int64), at.astype(np.int32), times[at].astype(np.float32), change[at].astype(np.float16))


def _unpacked(blob: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    raw = _unzip(blob)
    n = int(np.frombuffer(raw, np.int64, 1)[0])
    at, times = np.frombuffer(raw, np.int32, n, 8), np.frombuffer(raw, np.float32, n, 8 + 4 * n)
    return at, times, np.frombuffer(raw, np.float16, -1, 8 + 8 * n).reshape(n, -1) if n else np.zeros((0, 1), np.float16)


def _changes(model_of, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    model = model_of()
    start = [t.copy() for t in model.tables]
    learner, any_rows = _Learner(model), False
    for b in batches:
        for _, buf, offs in slices(b.column("text")):
            model.run(*model.tokens(buf, offs), learner)
            any_rows = True
    if not any_rows:
        return
    chunk, blobs = [], []
    for t, (new, old, rows) in enumerate(zip(model.tables, start, CHUNK_ROWS, strict=True)):
        for i in range(0, len(new), rows):
            chunk.append(len(chunk))
            blobs.append(_packed(learner.times[t][i : i + rows], new[i : i + rows] - old[i : i + rows]))
    yield pa.RecordBatch.from_arrays([pa.array(chunk, pa.int32()), pa.array(blobs, pa.binary())], names=["chunk", "blob"])


def _sum_blobs(df: DataFrame, by: list[str]) -> DataFrame:
    def run(pdf):
        times = change = None
        for x in pdf["blob"]:
            at, k, c = _unpacked(x)
            if not len(at):
                continue
            if times is None:
                times, change = np.zeros(max(CHUNK_ROWS)), np.zeros((max(CHUNK_ROWS) if c.shape[1] == 1 else CHUNK_ROWS[0], c.shape[1]))
            times[at] += k
            change[at] += c * k[:, None].astype(float)
        out = pdf.iloc[:1].copy()
        out["blob"] = [_packed(np.zeros(1), np.zeros((1, 1))) if times is None else _packed(times[: len(change)], change / np.maximum(times[: len(change), None], 1e-9))]
        return out

    return df.groupBy(*by).applyInPandas(run, "chunk int, part int, blob binary")


def train(docs: DataFrame, model: Model, rounds: int = ROUNDS) -> Model:
    """Improves ``model`` on ``docs`` (doc_id, text), each used in one round."""
    spark = docs.sparkSession
    for i in range(rounds):
        shared = spark.sparkContext.broadcast(model)

        def own(shared=shared):
            import copy

            m = copy.copy(shared.value)
            m.outer, m.inner, m.tree = (t.copy() for t in m.tables)
            return m

        mine = docs.where(F.pmod(F.xxhash64("doc_id", F.lit(7)), F.lit(rounds)) == i).select("text")
        got = mine.mapInArrow(lean(lambda b, own=own: _changes(own, b)), "chunk int, blob binary").withColumn("part", F.pmod(F.spark_partition_id(), F.lit(16)))
        total = {r["chunk"]: _unpacked(bytes(r["blob"])) for r in _sum_blobs(_sum_blobs(got, ["chunk", "part"]), ["chunk"]).collect()}
        at = 0
        for table, rows in zip(model.tables, CHUNK_ROWS, strict=True):
            for a in range(0, len(table), rows):
                if at in total:
                    rows_at, _, change = total[at]
                    if len(rows_at):
                        table[a + rows_at] += change
                at += 1
    return model


def score(docs: DataFrame) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score), one row per document row."""
    d = narrow(docs, doc_id="long", text="string")
    d = d.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).select("doc_id", "text", F.xxhash64("text").alias("th"), (fold("doc_id", 10) != 0).alias("train"))
    counted = cut(d.mapInArrow(lean(_count), _COUNTED), "op8-counted")
    blobs = counted.where("kind < 2").select("bucket", "kind", "n", "m", "blob")
    parts = cut(blobs.repartition(BUCKETS, "bucket").sortWithinPartitions("bucket", "kind").mapInArrow(lean(_weigh), _PARTS), "op8-parts")
    per_doc = counted.where("kind = 2").select("doc_id", "th", "n_tokens", "train")
    ends = per_doc.where("train").count()
    tokens, types = parts.where("kind = 3").agg(F.coalesce(F.sum("part"), F.lit(0.0)), F.coalesce(F.sum("known"), F.lit(0))).first()
    total, types = int(tokens) + ends, types + (ends > 0)
    top = parts.where("kind = 4").select("word", "count").orderBy(F.desc("count"), "word").limit(WORDS).collect()
    top = [(r["word"], r["count"]) for r in top]
    leaves = np.full(1 << DEPTH, 0.1)  # one never seen word in each
    for r in parts.where("kind = 5").groupBy("word").agg(F.sum("part").alias("part")).collect():
        leaves[r["word"]] += r["part"]
    for w, c in top:
        leaves[(w % (1 << 64)) >> (64 - DEPTH)] -= c + 0.1
    model = train(d.where("train"), Model(top, ends, np.maximum(leaves, 0.05)))
    shared = d.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in batches:
            got = [m.score(buf, offs) for _, buf, offs in slices(b.column("text"))]
            cols = [np.concatenate(x) for x in zip(*got, strict=True)] if got else [np.zeros(0)] * 2
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("th"), pa.array(cols[0]), pa.array(cols[1])], names=["doc_id", "th", "p", "shares"])

    scored = d.select("doc_id", "text", "th").mapInArrow(lean(run), "doc_id long, th long, p double, shares double")
    zero, none = F.lit(0.0), F.lit(0).cast("long")
    rows = per_doc.select("doc_id", "th", F.lit(1).cast("long").alias("copies"), "n_tokens", zero.alias("part"), none.alias("known"), zero.alias("p"), zero.alias("shares"))
    rows = rows.union(parts.where("kind = 1").select("doc_id", "th", none, none, "part", "known", zero, zero))
    rows = rows.union(scored.select("doc_id", "th", none, none, zero, none, "p", "shares"))
    g = rows.groupBy("doc_id", "th").agg(F.sum("copies").alias("copies"), F.max("n_tokens").alias("n_tokens"), *[F.sum(c).alias(c) for c in ("part", "known", "p", "shares")])
    part, shares, p = (F.col(c) / F.col("copies") for c in ("part", "shares", "p"))
    known = (F.col("known") / F.col("copies")).cast("long")
    log10 = lambda x: float(np.log10(x))
    g = g.withColumn("_", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return g.select(
        "doc_id", (fold("doc_id", 10) == 0).alias("held_out"), "n_tokens", (known + F.lit(1 if ends else 0)).cast("long").alias("n_known"), F.lit(total).cast("long").alias("train_tokens"),
        (part + F.lit(log10(ends + 0.1)) - F.col("n_tokens") * F.lit(log10(total + 0.1 * (types + 1)))).alias("base_score"),
        (p + part - shares).alias("score"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return score(table(spark, sf_dir, "documents"))
