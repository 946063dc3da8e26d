"""Jaccard self-join of word-shingle sets by token-combination prefixes.

A token is a 64-bit hash of ``width`` consecutive words; two sets link when ``percent`` of their union is
common.  All sets order their tokens by rarity.  Two sets that link must meet in their prefixes: a set of n
tokens can afford n - need misses, where need is the percentage of n, rounded up.  Rare tokens are indexed singly.  Frequent tokens are dealt into groups and indexed in
pairs of one group; the first of a group pays for nothing, so the prefix is extended until it holds
n - need + 1 tokens beyond the first of each group.  If two sets met in no single rare token and in at most
one frequent token of each group, one of them would have more misses than it can afford; so no link is lost.

Rarity comes from a sketch of fixed size that counts every document (``CELLS`` counters); it only orders
tokens and says which are frequent, so it steers cost and not results.  Sets are compared within bands of
sizes, each band with a number of groups in keeping with its sizes; a set near the upper edge of its band
enters the next one too.

A prefix is extended by ``EXTRA`` further paid tokens, so two sets that link share ``EXTRA`` + 1 keys at
least (small bands are left as they are, and one key is enough).  Keys of up to ``SMALL`` sets give their
pairs, and the pairs that share enough keys are verified.

Only connectivity is asked for, so the sets of a larger key are not expanded into pairs: they are verified
against one of them, and where they then lie in one component the key is done.  The others go through
further leader rounds while that pays; what then remains across components is compared pair by pair on
parity bitmaps (each token flips one of 256 bits; the bits that differ are no more than the tokens that do),
in cells of at most about ``BLOCK`` sets a side, and the pairs that this cannot rule out are verified.
Equal sets are one node throughout.  Verification is exact on the sets of tokens.

Edge cases: null and empty texts have no set, size 0, and are alone; a row with a null doc_id takes part but
names no component (its component is null if all its members' ids are); repeated rows are equal sets; other
columns are ignored by ``cluster`` and carried by ``keep_one``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop_cut, narrow
from .components import components, extended
from .textbytes import chain, lean, mix, signed, slices, span_hashes, words

CELLS, CHUNK = 1 << 22, 1 << 16
BITS = 1 << 23
LEADER_ROUNDS = 2
BLOCK, CELL = 4096, 1 << 18
EXTRA, SMALL = 4, 32


def _sets(column: pa.Array, width: int) -> Iterator[tuple[int, np.ndarray]]:
    """(row, sorted distinct tokens) of each text."""
    for at, buf, offs in slices(column):
        low, s, e, _, first = words(buf, offs)
        h = span_hashes(low, s, e)
        sh = chain([h[j : len(h) - width + 1 + j] for j in range(width)]) if len(h) >= width else h[:0]
        for r in range(len(offs) - 1):
            a, b = first[r], first[r + 1]
            if b - a >= width:
                yield at + r, np.unique(sh[a : b - width + 1])
            elif b > a:
                yield at + r, chain([h[i : i + 1] for i in range(a, b)])
            else:
                yield at + r, h[:0]


def _marks(u: np.ndarray) -> tuple[np.uint64, np.uint64]:
    """Two order-free fingerprints of a set."""
    return mix(u).sum(dtype=np.uint64), mix(u ^ np.uint64(0x5851F42D4C957F2D)).sum(dtype=np.uint64)


def _profile(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, held, n_held = np.zeros(CELLS, np.uint32), [], 0

        def add():
            nonlocal counts, held, n_held
            if held:
                counts += np.bincount(np.concatenate(held).astype(np.int64), minlength=CELLS).astype(np.uint32)
            held, n_held = [], 0

        for b in batches:
            n, s1, s2 = (np.zeros(b.num_rows, t) for t in (np.int64, np.uint64, np.uint64))
            for r, u in _sets(b.column("text"), width):
                n[r] = len(u)
                s1[r], s2[r] = _marks(u)
                held.append((u & np.uint64(CELLS - 1)).astype(np.int32))
                n_held += len(u)
                if n_held > 500_000:
                    add()
            none = pa.nulls(b.num_rows, pa.int32())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(n), pa.array(signed(s1)), pa.array(signed(s2)), none, pa.nulls(b.num_rows, pa.binary())], names=_PROFILE)
        add()
        if counts.any():
            parts = counts.reshape(-1, CHUNK)
            k = len(parts)
            yield pa.RecordBatch.from_arrays([pa.nulls(k, pa.int64())] * 4 + [pa.array(np.arange(k, dtype=np.int32)), pa.array([_pack(p) for p in parts], pa.binary())], names=_PROFILE)

    return run


_PROFILE = ["doc_id", "n", "s1", "s2", "chunk", "cells"]


def _pack(x: np.ndarray) -> bytes:
    return pa.compress(x.astype(np.uint32).tobytes(), codec="zstd", asbytes=True)


def _unpack(x: bytes) -> np.ndarray:
    return np.frombuffer(pa.decompress(x, CHUNK * 4, codec="zstd", asbytes=True), np.uint32)


def _summed(df: DataFrame, by: list[str]) -> DataFrame:
    def run(pdf):
        total = np.zeros(CHUNK, np.uint64)
        for x in pdf["cells"]:
            total += _unpack(x)
        out = pdf.iloc[:1].copy()
        out["cells"] = [_pack(np.minimum(total, 2**32 - 1))]
        return out

    return df.groupBy(*by).applyInPandas(run, "chunk int, part int, cells binary")


def rarity(profile: DataFrame) -> tuple[np.ndarray, int]:
    """Levels (8 a doubling of the count) of the sketch's cells, and the level above which a token is
    frequent: counts beyond what a full cell shows by chance (four standard deviations) and 16 more."""
    parts = profile.where("chunk IS NOT NULL").select("chunk", F.pmod(F.spark_partition_id(), F.lit(64)).alias("part"), "cells")
    total = _summed(_summed(parts, ["chunk", "part"]), ["chunk"]).select("chunk", "cells").collect()
    level = lambda x: np.minimum(255, np.rint(8 * np.log2(1.0 + x)))
    levels, n = np.zeros((CELLS // CHUNK, CHUNK), np.uint8), 0
    for r in total:  # a chunk at a time
        counts = _unpack(bytes(r["cells"]))
        levels[r["chunk"]] = level(counts)
        n += int(counts.sum(dtype=np.uint64))
    return levels.ravel(), int(level(n / CELLS + 4 * np.sqrt(n / CELLS) + 16))


def least_size(percent: int) -> int:
    """Size below which only an equal set can reach the threshold."""
    return -(-percent // (100 - percent))


def keys_of(u: np.ndarray, levels: np.ndarray, frequent: int, percent: int) -> np.ndarray:
    """The index keys of a set of at least ``least_size``: hashes of (band, token) or (band, token pair)."""
    n = len(u)
    enough = n - -(-percent * n // 100) + 1
    lev = levels[u & np.uint64(CELLS - 1)]
    order = np.argsort(lev.astype(np.uint64) << np.uint64(56) | u >> np.uint64(8))
    u, lev = u[order], lev[order]
    all_rare = int(np.searchsorted(lev, frequent, side="right"))
    band = n.bit_length() - 1
    out = []
    for b in (band, band + 1) if 100 * n >= percent << (band + 1) else (band,):
        need = enough + (EXTRA if b >= 4 else 0)
        rare = min(need, all_rare)
        keys = [u[:rare]]
        if rare < need:
            rest = u[rare:]
            group = (rest >> np.uint64(20)) % np.uint64(max(1, (1 << b) * (100 - percent) * 6 // 1000))
            _, first = np.unique(group, return_index=True)
            paid = np.ones(len(rest), np.int64)
            paid[first] = 0
            end = int(np.searchsorted(np.cumsum(paid), need - rare)) + 1
            g = np.argsort(group[:end], kind="stable")
            tok, grp = rest[:end][g], group[:end][g]
            gap = 1
            while gap < len(tok) and (same := grp[gap:] == grp[:-gap]).any():
                x, y = tok[gap:][same], tok[:-gap][same]
                keys.append(chain([np.maximum(x, y), np.minimum(x, y)]))
                gap += 1
        key = mix(np.concatenate(keys) + np.uint64((b + 1) * 0xA0761D6478BD642F % 2**64))
        out.append(key | np.uint64(1) if b < 4 else key & ~np.uint64(1))  # odd: one shared key is enough
    return np.concatenate(out)


def _index(docs: DataFrame, levels: np.ndarray, frequent: int, width: int, percent: int) -> DataFrame:
    least = least_size(percent)
    shared = docs.sparkSession.sparkContext.broadcast(levels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        lev = shared.value
        keys, sets, n = [], [], 0
        for b in batches:
            for _, u in _sets(b.column("text"), width):
                s1 = int(_marks(u)[0]) if len(u) >= least else 0
                if len(u) < least or s1 in seen:
                    continue
                if len(seen) < 200_000:  # copies of earlier rows of the task; later stages remove the others
                    seen.add(s1)
                k = keys_of(u, lev, frequent, percent)
                keys.append(k)
                sets.append(np.full(len(k), s1, np.uint64))
                n += len(k)
                if n > 200_000:
                    yield pa.RecordBatch.from_arrays([pa.array(signed(np.concatenate(x))) for x in (keys, sets)], names=["key", "s1"])
                    keys, sets, n = [], [], 0
        if n:
            yield pa.RecordBatch.from_arrays([pa.array(signed(np.concatenate(x))) for x in (keys, sets)], names=["key", "s1"])

    return docs.select("text").mapInArrow(lean(run), "key long, s1 long")


_TOKENS = ["s1", "tokens", "size", "p0", "p1", "p2", "p3"]


def _tokens(docs: DataFrame, ids: DataFrame, width: int, percent: int) -> DataFrame:
    """(s1, tokens, size, parity bitmap) of the sets in ``ids``: a bit filter of fixed size first, then a join."""
    least = least_size(percent)
    slot = F.pmod("s1", F.lit(BITS)).cast("int")
    bits = ids.select(slot.alias("x")).groupBy((F.col("x") / 32).cast("int").alias("i")).agg(F.expr("bit_or(shiftleft(1, pmod(x, 32)))").alias("w")).toArrow()
    table = np.zeros(BITS // 32, np.int32)
    table[bits.column("i").to_numpy()] = bits.column("w").to_numpy()
    shared = docs.sparkSession.sparkContext.broadcast(np.unpackbits(table.view(np.uint8), bitorder="little").astype(bool) if len(table) else table)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        there, seen = shared.value, set()
        names, toks, size = [], [], 0

        def flush():
            ends = np.cumsum([0, *map(len, toks)]).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(signed(np.concatenate(toks))))
            bits = np.stack([np.bincount((u >> np.uint64(56)).astype(np.int64), minlength=256) & 1 for u in toks])
            words_ = np.packbits(bits.astype(np.uint8), axis=1, bitorder="little").view(np.int64)
            sizes = pa.array([len(u) for u in toks], pa.int64())
            return pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), lists, sizes, *[pa.array(np.ascontiguousarray(words_[:, i])) for i in range(4)]], names=_TOKENS)

        for b in batches:
            for _, u in _sets(b.column("text"), width):
                s1 = int(_marks(u)[0].astype(np.int64)) if len(u) >= least else 0
                if len(u) < least or not there[s1 % BITS] or s1 in seen:
                    continue
                if len(seen) < 200_000:
                    seen.add(s1)
                names.append(s1)
                toks.append(u)
                size += len(u)
                if size > 500_000:
                    yield flush()
                    names, toks, size = [], [], 0
        if names:
            yield flush()

    out = docs.select("text").mapInArrow(lean(run), "s1 long, tokens array<long>, size long, p0 long, p1 long, p2 long, p3 long")
    return out.join(ids, "s1", "left_semi").groupBy("s1").agg(*[F.first(c).alias(c) for c in _TOKENS[1:]])


def _verified(pairs: DataFrame, tokens: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose sets reach the threshold."""
    x = pairs.join(tokens.select(F.col("s1").alias("a"), F.col("tokens").alias("ta")), "a")
    x = x.join(tokens.select(F.col("s1").alias("b"), F.col("tokens").alias("tb")), "b")
    na, nb = F.size("ta"), F.size("tb")
    x = x.where(100 * F.least(na, nb) >= percent * F.greatest(na, nb))
    x = x.select("a", "b", (na + nb).alias("both"), F.size(F.array_intersect("ta", "tb")).alias("common"))
    return x.where(100 * F.col("common") >= percent * (F.col("both") - F.col("common"))).select("a", "b")


def _meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Over (key, s1) sorted by both: pairs of sets with the number of keys they share (key null), and the
    rows of keys with more than ``SMALL`` sets (b null)."""
    names, left = ["key", "a", "b", "n"], (np.zeros(0, np.int64), np.zeros(0, np.int64))
    pairs: list[np.ndarray] = []

    def big(key, sets):
        z = len(sets)
        return pa.RecordBatch.from_arrays([pa.array(key), pa.array(sets), pa.nulls(z, pa.int64()), pa.nulls(z, pa.int64())], names=names)

    def flush():
        x = np.concatenate(pairs, axis=1)
        pairs.clear()
        order = np.lexsort((x[1], x[0]))
        x = x[:, order]
        new = np.flatnonzero(np.r_[True, (x[:2, 1:] != x[:2, :-1]).any(axis=0)])
        return pa.RecordBatch.from_arrays([pa.nulls(len(new), pa.int64()), pa.array(x[0, new]), pa.array(x[1, new]), pa.array(np.add.reduceat(x[2], new))], names=names)

    def groups(k, v):
        at = np.flatnonzero(np.r_[True, k[1:] != k[:-1]])
        m = np.diff(np.r_[at, len(k)])
        for size in np.unique(m[(m > 1) & (m <= SMALL)]):
            rows = v[at[m == size][:, None] + np.arange(size)]
            odd = np.where(k[at[m == size]] & 1, EXTRA + 1, 1)
            i, j = np.triu_indices(size, 1)
            pairs.append(np.stack([rows[:, i].ravel(), rows[:, j].ravel(), np.repeat(odd, len(i))]))
        large = np.repeat(m > SMALL, m)
        return (k[large], v[large])

    for b in batches:
        k = np.concatenate([left[0], b.column("key").to_numpy()])
        v = np.concatenate([left[1], b.column("s1").to_numpy()])
        if not len(k):
            continue
        new = np.r_[True, (k[1:] != k[:-1]) | (v[1:] != v[:-1])]
        k, v = k[new], v[new]
        end = int(np.searchsorted(k, k[-1]))  # the last key may go on
        if end == 0 and len(k) > 100_000:  # one key and still more of it
            yield big(k[:-SMALL - 1], v[:-SMALL - 1])
            left = (k[-SMALL - 1 :], v[-SMALL - 1 :])
            continue
        left = (k[end:], v[end:])
        if end:
            lk, lv = groups(k[:end], v[:end])
            if len(lk):
                yield big(lk, lv)
        if sum(x.shape[1] for x in pairs) > 500_000:
            yield flush()
    if len(left[0]):
        lk, lv = groups(*left)
        if len(lk):
            yield big(lk, lv)
    if pairs:
        yield flush()


_CELL = ["key", "lo", "hi", "part", "s1", "label", "size", "p0", "p1", "p2", "p3", "earlier"]


def _compare(percent: int):
    """Over rows of ``_CELL`` sorted by cell (key, lo, hi): the pairs (a, b) between parts ``lo`` and ``hi`` of a key that
    lie in two components, that sizes and bitmaps do not rule out, and that share no earlier key."""

    def pairs(t: pa.RecordBatch) -> Iterator[np.ndarray]:
        key, lo, hi = (t.column(c)[0].as_py() for c in _CELL[:3])
        part, s1, label, size, *bits = (t.column(c).to_numpy() for c in _CELL[3:-1])
        bits = [p.view(np.uint64) for p in bits]  # of signed numbers numpy counts the bits of the absolute value
        lists = t.column("earlier")
        held = np.diff(lists.offsets.to_numpy())
        names, at = np.unique(lists.flatten().to_numpy(), return_inverse=True)
        start = np.cumsum(np.r_[0, held])
        codes = np.sort(np.repeat(np.arange(len(held)), held) * max(1, len(names)) + at)
        xs, y = np.flatnonzero(part == lo), np.flatnonzero(part == hi)
        for x in np.array_split(xs, max(1, len(xs) * len(y) // CELL)):
            ok = (label[x, None] != label[y]) & (100 * np.minimum(size[x, None], size[y]) >= percent * np.maximum(size[x, None], size[y]))
            if lo == hi:
                ok &= s1[x, None] < s1[y]
            i, j = np.nonzero(ok)
            i, j = x[i], y[j]
            differ = sum(np.bitwise_count(p[i] ^ p[j]).astype(np.int64) for p in bits)
            ok = (100 + percent) * differ <= (100 - percent) * (size[i] + size[j])
            i, j = i[ok], j[ok]
            for c in np.array_split(np.arange(len(i)), max(1, int(held[i].sum()) // CELL)):
                n = held[i[c]]
                step = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                code = np.repeat(j[c], n) * len(names) + at[np.repeat(start[i[c]], n) + step]
                met = np.searchsorted(codes, code)
                met = (met < len(codes)) & (codes[np.minimum(met, len(codes) - 1)] == code) if len(codes) else np.zeros(0, bool)
                new = np.bincount(np.repeat(np.arange(len(c)), n)[met], minlength=len(c)) == 0
                a, b = s1[i[c][new]], s1[j[c][new]]
                yield np.stack([np.minimum(a, b), np.maximum(a, b)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        left: list[pa.RecordBatch] = []

        def done(t):
            for x in pairs(t):
                if x.shape[1]:
                    yield pa.RecordBatch.from_arrays([pa.array(x[0]), pa.array(x[1])], names=["a", "b"])

        for b in batches:
            if not b.num_rows:
                continue
            cell = np.stack([b.column(c).to_numpy() for c in _CELL[:3]])
            ends = [0, *(np.flatnonzero((cell[:, 1:] != cell[:, :-1]).any(axis=0)) + 1), b.num_rows]
            if left and any(left[-1].column(c)[-1].as_py() != cell[k, 0] for k, c in enumerate(_CELL[:3])):
                yield from done(pa.concat_batches(left))
                left = []
            for u, v in zip(ends[:-1], ends[1:], strict=True):
                left.append(b.slice(u, v - u))
                if v < b.num_rows:
                    yield from done(pa.concat_batches(left))
                    left = []
        if left:
            yield from done(pa.concat_batches(left))

    return run


def _pairwise(marked: DataFrame, todo: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of every two sets of an open key that lie in two components and that sizes and bitmaps do not rule
    out.  A key's sets are dealt into parts and a task compares two parts; the shuffle is dealt by cells of this
    size and is no join, so a heavy key neither waits in one task nor is split into thousands.  Of the keys that a
    pair shares only the first gives it."""
    keys = todo.groupBy("s1").agg(F.collect_set("key").alias("keys"))
    m, part = F.col("m"), F.pmod(F.xxhash64("s1"), F.col("parts")).cast("int")
    parts = F.greatest(F.ceil(m / F.lit(BLOCK)), F.least(F.lit(4), F.ceil(m / F.lit(BLOCK // 16)))).cast("int")
    x = marked.join(keys, "s1").withColumn("parts", parts).withColumn("part", part)
    x = x.withColumn("earlier", F.filter("keys", lambda k: k < F.col("key"))).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    x = x.withColumn("lo", F.least("part", "other")).withColumn("hi", F.greatest("part", "other")).select(*_CELL)
    return x.repartition("key", "lo", "hi").sortWithinPartitions("key", "lo", "hi").mapInArrow(lean(_compare(percent)), "a long, b long").distinct()


def _open(posts: DataFrame, labels: DataFrame) -> DataFrame:
    """(key, s1, label, m) of the keys whose sets lie in several components, m rows each."""
    posts = posts.join(labels.withColumnRenamed("node", "s1"), "s1", "left").withColumn("label", F.coalesce("label", "s1"))
    posts = cut(posts, "op1-labelled")
    several = posts.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count("*").alias("m")).where("lo <> hi").select("key", "m")
    out = cut(posts.join(several, "key"), "op1-open")
    drop_cut(posts)
    return out


def links(docs: DataFrame, width: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """(profile, labels): a row per document (doc_id, n, s1, s2), and the component label of every set that
    is linked with another."""
    d = narrow(docs, doc_id="long", text="string")
    profile = cut(d.mapInArrow(lean(_profile(width)), "doc_id long, n long, s1 long, s2 long, chunk int, cells binary"), "op1-profile")
    levels, frequent = rarity(profile)
    index = _index(d, levels, frequent, width, percent)
    met = cut(index.repartition("key").sortWithinPartitions("key", "s1").mapInArrow(lean(_meet), "key long, a long, b long, n long"), "op1-met")
    posts = cut(met.where("b IS NULL").select("key", F.col("a").alias("s1")).distinct(), "op1-posts")
    ask = met.where("b IS NOT NULL").groupBy("a", "b").agg(F.sum("n").alias("n")).where(F.col("n") > EXTRA).select("a", "b")
    ask = cut(ask, "op1-ask")
    drop_cut(met)
    ids = ask.select(F.explode(F.array("a", "b")).alias("s1")).union(posts.select("s1")).distinct()
    tokens = cut(_tokens(d, ids, width, percent), "op1-tokens")
    labels, tried = cut(components(_verified(ask, tokens, percent)), "op1-labels"), ask
    for turn in range(LEADER_ROUNDS + 1):
        todo = _open(posts, labels)
        rows, pairs = todo.agg(F.count("*"), F.coalesce(F.sum("m"), F.lit(0))).first()
        if not rows:
            drop_cut(todo)
            break
        last = turn == LEADER_ROUNDS or (turn > 0 and pairs <= 20 * rows + 1_000_000)
        marked = todo.join(tokens.drop("tokens"), "s1")
        if last:
            ask = _pairwise(marked, todo, percent)
        else:
            lead = marked.groupBy("key").agg(F.min(F.struct(F.xxhash64(F.lit(turn), "key", "s1").alias("h"), *[F.col(c) for c in marked.columns if c != "key"])).alias("l")).select("key", "l.*")
            near = f"""x.key = y.key AND x.label <> y.label AND 100 * least(x.size, y.size) >= {percent} * greatest(x.size, y.size) AND
                {100 + percent} * ({' + '.join(f'bit_count(x.p{i} ^ y.p{i})' for i in range(4))}) <= {100 - percent} * (x.size + y.size)"""
            ask = marked.alias("x").join(lead.alias("y"), F.expr(near)).select(F.least("x.s1", "y.s1").alias("a"), F.greatest("x.s1", "y.s1").alias("b")).distinct()
        ask = cut(ask.join(tried, ["a", "b"], "left_anti"), "op1-ask")
        drop_cut(todo)
        tried = tried.union(ask)
        before, labels = labels, cut(extended(labels, _verified(ask, tokens, percent)), "op1-labels")
        drop_cut(before)
        if last:
            break
    drop_cut(posts, tokens)
    return profile.where("chunk IS NULL"), labels


def cluster(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id, s1), one row per document row."""
    profile, labels = links(docs, width, percent)
    sets = profile.where("n > 0").groupBy("s1").agg(F.min("doc_id").alias("least"))
    sets = sets.join(labels.withColumnRenamed("node", "s1"), "s1", "left").withColumn("label", F.coalesce("label", "s1"))
    sets = cut(sets, "op1-sets")
    named = sets.groupBy("label").agg(F.min("least").alias("component_id"))
    sets = cut(sets.join(named, "label").select("s1", "component_id"), "op1-named")
    out = profile.where("n > 0").join(sets, "s1").select("doc_id", F.col("n").alias("n_shingles"), "component_id", "s1")
    return out.union(profile.where("n = 0").select("doc_id", "n", F.col("doc_id"), "s1"))


def keep_one(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """Of each group the row with the least doc_id (of repeated rows one); all columns unchanged.  Rows
    without words and rows without an id stay."""
    names = [f"_c{i}" for i in range(len(docs.columns))]
    at = {c: n for n, c in zip(names, docs.columns, strict=True)}
    plain = docs.toDF(*names)
    d = plain.select(F.col(at["doc_id"]).cast("long").alias("doc_id"), F.col(at["text"]).cast("string").alias("text"))
    groups = cut(cluster(d, width, percent), "op1-groups")
    gone = groups.where("n_shingles > 0 AND doc_id <> component_id").select(F.col("doc_id").alias("_id")).distinct()
    out = plain.join(gone, F.col(at["doc_id"]).cast("long") == F.col("_id"), "left_anti")
    twice = groups.where("n_shingles > 0 AND doc_id IS NOT NULL").groupBy("doc_id").agg(F.count("*").alias("k")).where("k > 1").select(F.col("doc_id").alias("_id"))
    if not twice.isEmpty():
        same = cut(twice, "op1-twice")
        on = F.col(at["doc_id"]).cast("long") == F.col("_id")
        out = out.join(same, on, "left_anti").union(out.join(same, on, "left_semi").dropDuplicates([at["doc_id"]]))
    return out.toDF(*docs.columns)


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return cluster(table(spark, sf_dir, "documents"), width=3, percent=90).select("doc_id", "n_shingles", "component_id")
