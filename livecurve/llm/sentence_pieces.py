"""SentencePiece encoding and decoding by suffix-array matching and one relaxation over edges.

The vocabulary is a byte-pair model: its encoding is what merging the best-scored neighbours, leftmost
first, ends with.  Texts are cut where no piece can reach across (before a run of spaces, around characters
no piece has), and the distinct stretches of a batch are put into one text.  A suffix array of it, sorted as
deep as the longest piece, gives by binary search the range of places where each piece occurs; each place is
an edge from its start to its end.  Edges are sorted by their end and relaxed in that order.

A shortest path over scores is not what a byte-pair model means, so relaxing follows another rule that gives
its encoding exactly: of a stretch's prefixes each has one encoding, which is the encoding of a shorter
prefix followed by one piece; a piece may follow another iff the two alone, written together, encode to just
those two.  An edge therefore sets its end's last piece iff its start is reached by a piece it may follow.

Vocabularies are read on the driver from a file whose path is a parameter, and broadcast (their size is that
of the file).  Nothing is trained.  Encoded stretches are remembered in a table of bounded size per worker.

Stretches of up to ``SHORT`` characters are relaxed together, a length at a time; longer ones (texts without spaces)
each by themselves, a character at a time.  A model is refused if it does not encode a set of probes as the
library does: other kinds than byte-pair, normalisation, no leading space, or characters joined from no pieces.

Edge cases: null and empty texts have no pieces and decode to the empty text; characters outside the
vocabulary become byte pieces; U+2581 in a text reads as a space, so such a text does not come back as it
was; repeated rows are encoded alike; other columns are ignored by ``encode_decode`` and carried by
``with_pieces``.
"""

from __future__ import annotations

import hashlib
import itertools
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import narrow
from .textbytes import lean

SPACE = "▁"
ID = np.dtype("<i4")
REMEMBERED = 250_000
SHORT = 512
MEMO = 100_000
PAIRS = 1_000_000  # pairs remembered, 9 bytes each
SLOTS = 20  # bits of the direct-mapped table in front of the pair tables
PART = 80_000  # characters of new stretches indexed at once; an edge takes about 100 bytes
TEXT_SLICE = 1_000_000
_CODERS: dict[str, Coder] = {}


def default_model() -> str:
    from livecurve import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def load(path: str | None = None) -> dict:
    """{pieces, scores, bytes, unknown} of a byte-pair model file without normalisation and with a leading space;
    any other is refused."""
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=path or default_model())
    n = m.get_piece_size()
    plain = [i for i in range(n) if not (m.is_control(i) or m.is_unknown(i) or m.is_unused(i) or m.is_byte(i))]
    vocab = {
        "ids": plain, "pieces": [m.id_to_piece(i) for i in plain], "scores": [m.get_score(i) for i in plain],
        "bytes": {int(m.id_to_piece(i)[3:5], 16): i for i in range(n) if m.is_byte(i)}, "unknown": m.unk_id(), "size": n,
    }
    names = [p.replace(SPACE, " ") for p in vocab["pieces"]]
    some = names[:: max(1, len(names) // 200)]
    probes = [*some, *(a.strip() + b for a, b in zip(some, reversed(some), strict=True)), "".join(some), " ".join(names[-50:]), "ab", " a  b ", "\t\n", "Ａﬁ①", "漢😀é"]
    if not plain or [list(x) for x in coder(vocab).encode(probes)] != m.encode(probes):
        raise ValueError("not a byte-pair model with a leading space and without normalisation")
    return vocab


class Coder:
    def __init__(self, vocab: dict):
        self.pieces, self.ids = vocab["pieces"], np.array(vocab["ids"], np.int64)
        self.score = dict(zip(self.pieces, vocab["scores"], strict=True))
        self.byte_ids, self.unknown = vocab["bytes"], vocab["unknown"]
        self.out: list[bytes] = [b""] * vocab["size"]
        for i, p in zip(vocab["ids"], self.pieces, strict=True):
            self.out[i] = p.replace(SPACE, " ").encode()
        for b, i in self.byte_ids.items():
            self.out[i] = bytes([b])
        self.chars = sorted({c for p in self.pieces for c in p})
        inside = "".join(re.escape(c) for c in self.chars if c != SPACE)
        if any(SPACE in p.lstrip(SPACE) for p in self.pieces):
            self.cut = re.compile(f"[{SPACE}{inside}]+|.", re.S)
        else:
            self.cut = re.compile(f"{SPACE}+[{inside}]*|[{inside}]+|.", re.S)
        whole = [i for i, p in enumerate(self.pieces) if len(p) == 1 or self._merge(p) == [p]]
        order = sorted(whole, key=lambda i: self.pieces[i])
        self.names = [self.pieces[i] for i in order]  # of the pieces that some text can encode to, sorted
        self.own = self.ids[order]
        self.length = np.array([len(p) for p in self.names])
        self.deep = int(self.length.max())
        self.code = {c: i + 1 for i, c in enumerate(self.chars)}
        self.grid = np.zeros((len(self.names), self.deep), np.int32)
        for i, p in enumerate(self.names):
            self.grid[i, : len(p)] = [self.code[c] for c in p]
        self.remembered = REMEMBERED
        self.known: dict[str, bytes] = {}  # ids, 32-bit little-endian
        self.memo: dict[int, bool] = {}
        self.pair_keys, self.pair_ok = np.zeros(0, np.int64), np.zeros(0, bool)
        self.new_keys, self.new_ok = np.zeros(0, np.int64), np.zeros(0, bool)
        self.slot_keys, self.slot_ok = np.full(1 << SLOTS, -1, np.int64), np.zeros(1 << SLOTS, bool)

    def _merge(self, s: str) -> list[str]:
        parts = list(s)
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                v = self.score.get(parts[i] + parts[i + 1])
                if v is not None and (best is None or v > best):
                    best, at = v, i
            if at < 0:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def _may_follow(self, keys: np.ndarray) -> np.ndarray:
        """Whether the second piece of each pair (first * pieces + second) may follow the first."""
        slot = ((keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - SLOTS)).view(np.int64)
        out = self.slot_ok[slot]
        miss = np.flatnonzero(self.slot_keys[slot] != keys)
        if len(miss):
            out[miss] = self._looked_up(keys[miss])
            self.slot_keys[slot[miss]], self.slot_ok[slot[miss]] = keys[miss], out[miss]
        return out

    def _looked_up(self, keys: np.ndarray) -> np.ndarray:
        out, left = np.zeros(len(keys), bool), np.ones(len(keys), bool)
        for table, ok in ((self.pair_keys, self.pair_ok), (self.new_keys, self.new_ok)):
            if len(table):
                i = np.minimum(np.searchsorted(table, keys), len(table) - 1)
                hit = table[i] == keys
                out[hit], left = ok[i[hit]], left & ~hit
        if left.any():
            fresh = np.unique(keys[left])
            n = len(self.names)
            ok = np.array([self._merge(self.names[a] + self.names[b]) == [self.names[a], self.names[b]] for a, b in zip((fresh // n).tolist(), (fresh % n).tolist(), strict=True)], bool)
            out[left] = ok[np.searchsorted(fresh, keys[left])]
            k, v = np.concatenate([self.new_keys, fresh]), np.concatenate([self.new_ok, ok])
            order = np.argsort(k)
            self.new_keys, self.new_ok = k[order], v[order]
            if len(k) > 20_000:
                k, v = np.concatenate([self.pair_keys, self.new_keys]), np.concatenate([self.pair_ok, self.new_ok])
                if len(k) > PAIRS:
                    k, v = self.new_keys, self.new_ok
                order = np.argsort(k)
                self.pair_keys, self.pair_ok = k[order], v[order]
                self.new_keys, self.new_ok = np.zeros(0, np.int64), np.zeros(0, bool)
        return out

    def _suffixes(self, x: np.ndarray) -> np.ndarray:
        """Positions in order of their next ``deep`` characters, by doubling."""
        rank, k = x.astype(np.int64), 1
        order = np.argsort(rank, kind="stable")
        while k < self.deep:
            nxt = np.zeros(len(rank), np.int64)
            nxt[:-k] = rank[k:]
            key = rank << np.int64(32) | nxt
            order = np.argsort(key)
            step = np.ones(len(key), np.int64)
            step[1:] = key[order[1:]] != key[order[:-1]]
            rank = np.empty(len(key), np.int64)
            rank[order] = np.cumsum(step)
            k *= 2
        return order

    def _ranges(self, x: np.ndarray, sa: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """[lo, hi) in the suffix array of each piece, by binary search a character at a time."""
        lo, hi = np.zeros(len(self.names), np.int64), np.full(len(self.names), len(sa), np.int64)
        padded = np.concatenate([x, np.zeros(self.deep, x.dtype)])
        for j in range(self.deep):
            go = np.flatnonzero((self.length > j) & (lo < hi))
            if not len(go):
                break
            want = self.grid[go, j]
            ends = []
            for more in (0, 1):
                a, b = lo[go].copy(), hi[go].copy()
                while (open_ := a < b).any():
                    mid = (a + b) >> 1
                    less = open_ & (padded[sa[np.minimum(mid, len(sa) - 1)] + j] < want + more)
                    a, b = np.where(less, mid + 1, a), np.where(open_ & ~less, mid, b)
                ends.append(a)
            lo[go], hi[go] = ends
        return lo, hi

    def _encode_long(self, stretch: str) -> bytes:
        """Pieces of one long stretch: its edges in order of their ends, relaxed one by one."""
        piece, start, end = self._edges([stretch])[:3]
        order = np.argsort(end, kind="stable")
        n, memo, length = len(self.names), self.memo, self.length
        last = [-1] * (len(stretch) + 1)
        for p, s, e in zip(piece[order].tolist(), start[order].tolist(), end[order].tolist(), strict=True):
            if last[e] >= 0:
                continue
            if s == 0:
                last[e] = p
                continue
            before = last[s]
            if before < 0:
                continue
            ok = memo.get(before * n + p)
            if ok is None:
                if len(memo) > MEMO:
                    memo.clear()
                ok = memo[before * n + p] = self._joins(self.names[before], self.names[p])
            if ok:
                last[e] = p
        back, at = [], len(stretch)
        while at > 0:
            back.append(last[at])
            at -= int(length[last[at]])
        return self.own[back[::-1]].astype(ID).tobytes()

    def _joins(self, a: str, b: str) -> bool:
        """Whether the two pieces, written together, encode to just those two."""
        return self._merge(a + b) == [a, b]

    def _edges(self, stretches: list[str]):
        """Every place where a piece occurs: (piece, start, end, level, begins); level is the length up to its end."""
        lens = np.array([len(s) for s in stretches])
        begin = np.concatenate([[0], np.cumsum(lens + 1)[:-1]])
        codes = np.frombuffer("\0".join(stretches).encode("utf-32-le"), np.uint32)
        table = np.zeros(max(map(ord, self.chars)) + 1, np.int32)
        table[[ord(c) for c in self.chars]] = np.arange(1, len(self.chars) + 1)
        x = table[codes]
        sa = self._suffixes(x)
        lo, hi = self._ranges(x, sa)
        n = hi - lo
        piece = np.repeat(np.arange(len(n)), n)
        start = sa[np.arange(len(piece)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)]
        at = np.repeat(begin, lens + 1)[: len(x)]
        end = start + self.length[piece]
        return piece, start, end, end - at[start], begin, lens, len(x)

    def _encode(self, stretches: list[str]) -> list[bytes]:
        """Pieces of distinct short stretches of known characters."""
        piece, start, end, level, begin, lens, size = self._edges(stretches)
        order = np.argsort(level.astype(np.uint16) if len(level) and level.max() < 1 << 16 else level, kind="stable")  # radix
        piece, start, end, level = piece[order], start[order], end[order], level[order]
        steps = np.concatenate([[0], np.flatnonzero(level[1:] != level[:-1]) + 1, [len(level)]]) if len(level) else [0]
        last = np.full(size + 1, -1, np.int64)
        first = np.zeros(size + 1, bool)
        first[begin] = True
        for a, b in itertools.pairwise(steps):
            p, s, e = piece[a:b], start[a:b], end[a:b]
            ok = first[s]
            go = np.flatnonzero(~ok & (last[s] >= 0))
            ok[go] = self._may_follow(last[s[go]] * len(self.names) + p[go])
            last[e[ok]] = p[ok]
        back, count, pos, who = [], np.zeros(len(lens), np.int64), begin + lens, np.arange(len(lens))
        while len(pos):
            p = last[pos]
            back.append((who, p))
            count[who] += 1
            pos = pos - self.length[p]
            more = pos > begin[who]
            pos, who = pos[more], who[more]
        ends = np.cumsum(count)
        flat = np.empty(int(ends[-1]), np.int64)
        for k, (who, p) in enumerate(back):
            flat[ends[who] - 1 - k] = p
        flat, ends = self.own[flat].astype(ID).tobytes(), (4 * ends).tolist()
        return [flat[a:b] for a, b in zip([0, *ends[:-1]], ends, strict=True)]

    def encode(self, texts: list[str]) -> Iterator[list[int]]:
        return (np.frombuffer(x, ID).tolist() for x in self.packed(texts))

    def packed(self, texts: list[str]) -> Iterator[bytes]:
        """The ids of each text, 32-bit little-endian."""
        cuts = [self.cut.findall((SPACE + t).replace(" ", SPACE)) if t else [] for t in texts]
        new = set().union(*cuts).difference(self.known)
        if new:
            if len(self.known) + len(new) > self.remembered:
                self.known = {}
                new = set().union(*cuts)
            odd = [s for s in new if s[0] not in self.code]
            for s in odd:
                b = s.encode("utf-8", "replace")
                self.known[s] = np.array([self.byte_ids.get(c, self.unknown) for c in b] if self.byte_ids else [self.unknown], ID).tobytes()
            plain = new.difference(odd)
            long = [s for s in plain if len(s) > SHORT]
            self.known.update((s, self._encode_long(s)) for s in long)
            plain, at = list(plain.difference(long)), 0
            while at < len(plain):
                upto, size = at, 0
                while upto < len(plain) and (size < PART or upto == at):
                    size += len(plain[upto]) + 1
                    upto += 1
                part = plain[at:upto]
                self.known.update(zip(part, self._encode(part), strict=True))
                at = upto
        get = self.known.__getitem__
        for c in cuts:
            yield b"".join(map(get, c))

    def decode(self, ids: list[int]) -> str:
        text = b"".join(map(self.out.__getitem__, ids)).decode("utf-8", "replace")
        return text[1:] if text.startswith(" ") else text


def coder(vocab: dict) -> Coder:
    """The worker's coder of a vocabulary."""
    key = hashlib.md5(repr((vocab["pieces"], vocab["scores"])).encode()).hexdigest()
    if key not in _CODERS:
        _CODERS.clear()
        _CODERS[key] = Coder(vocab)
    return _CODERS[key]


def _texts(column: pa.Array) -> Iterator[tuple[int, list[str]]]:
    at, held, size = 0, [], 0
    for i, t in enumerate(column):
        t = t.as_py() or ""
        held.append(t)
        size += len(t)
        if size >= TEXT_SLICE:
            yield at, held
            at, held, size = i + 1, [], 0
    if held:
        yield at, held


_SCHEMA = "doc_id long, n_tokens long, n_byte_tokens long, ids_sha256 string, decoded_sha256 string, same boolean"


def encode_decode(docs: DataFrame, path: str | None = None, remembered: int = REMEMBERED) -> DataFrame:
    """A row per document row: number of pieces and of byte pieces, sha256 of the ids (little-endian 32-bit)
    and of the text decoded from them, and whether that is the text.  ``remembered``: encoded stretches that a
    worker keeps, some 250 bytes each; fewer take more time and give the same."""
    d = narrow(docs, doc_id="long", text="string")
    shared = d.sparkSession.sparkContext.broadcast(load(path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = coder(shared.value)
        c.remembered = remembered
        low, high = (min(c.byte_ids.values()), max(c.byte_ids.values())) if c.byte_ids else (0, -1)
        for b in batches:
            for at, texts in _texts(b.column("text")):
                rows = []
                for t, ids in zip(texts, c.packed(texts), strict=True):
                    a = np.frombuffer(ids, ID)
                    back = c.decode(a.tolist())
                    rows.append((len(a), int(((a >= low) & (a <= high)).sum()), hashlib.sha256(ids).hexdigest(), hashlib.sha256(back.encode("utf-8", "replace")).hexdigest(), back == t))
                n, nb, h, dh, same = zip(*rows, strict=True)
                yield pa.RecordBatch.from_arrays([b.column("doc_id").slice(at, len(texts)), pa.array(n, pa.int64()), pa.array(nb, pa.int64()), pa.array(h), pa.array(dh), pa.array(same)], names=["doc_id", "n_tokens", "n_byte_tokens", "ids_sha256", "decoded_sha256", "same"])

    return d.mapInArrow(lean(run), _SCHEMA)


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, ids), a row per document row."""
    d = narrow(docs, doc_id="long", text="string")
    shared = d.sparkSession.sparkContext.broadcast(load(path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = coder(shared.value)
        for b in batches:
            for at, texts in _texts(b.column("text")):
                ids = pa.array(list(c.encode(texts)), pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays([b.column("doc_id").slice(at, len(texts)), ids], names=["doc_id", "ids"])

    return d.mapInArrow(lean(run), "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, text) from (doc_id, ids)."""
    e = encoded.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("ids").cast("array<int>").alias("ids"))
    shared = e.sparkSession.sparkContext.broadcast(load(path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = coder(shared.value)
        for b in batches:
            texts = [c.decode([i for i in x if i is not None and 0 <= i < len(c.out)]) for x in ((y.as_py() or []) for y in b.column("ids"))]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return e.mapInArrow(lean(run), "doc_id long, text string")


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return encode_decode(table(spark, sf_dir, "documents"))
