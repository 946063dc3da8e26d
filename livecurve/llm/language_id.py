"""Language identification by rank-order n-gram profiles.

A profile lists the most frequent letter n-grams (one to three letters, word edges count as a letter) of a
language in order of frequency.  A document is given the language whose profile its own list is least out
of place with: the sum, over the document's most frequent n-grams, of how far each stands from its place in
the profile, a fixed penalty where the profile lacks it.

Letters are folded to lower case and to 255 symbols: Latin letters keep a symbol each, others share the
remaining ones by their code point.  Profiles count every training document of each language; every document
is scored whole.

``keep`` drops what scores less than half the median of held-out documents of the same language and length.
Scores fall as texts get shorter, so ``thresholds`` scores beginnings of many lengths of all held-out
documents and takes a median for each language and power of two of letters.  Under some 20 letters gibberish
and language are too close to be told apart.

Edge cases: null, empty or letterless texts give ``und`` with score 0; without any learned language all do;
repeated rows are scored alike; other columns are ignored by ``predict`` and carried by ``keep``.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import fold, narrow
from .textbytes import lean, slices

TOP = 300
SHARE = 0.5  # of the held-out median
LEAST_HELD = 20  # held-out scores that a median needs
CLASSES = 24  # powers of two of letters
PLACES = 10_000  # of a score that is counted
HELD = 1_000_000
UND = "und"
_SYM: np.ndarray | None = None


def _symbols() -> np.ndarray:
    """Symbol of each code point: 0 for what is no letter."""
    global _SYM
    if _SYM is None:
        sym = np.zeros(0x110000, np.uint8)
        for c in range(0x30000):
            ch = chr(c)
            if unicodedata.category(ch)[0] == "L":
                low = ord(ch.lower()[0])
                sym[c] = low if low < 256 else 128 + low % 96
        sym[0x30000:0x32400] = 128
        _SYM = sym
    return _SYM


def _runs(column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, rows, symbols with an edge around each text, row of each symbol); at most 250 rows."""
    sym = _symbols()
    for at, buf, offs in slices(column):
        for a in range(0, len(offs) - 1, 250):
            o = offs[a : a + 251]
            part = buf[o[0] : o[-1]]
            text = part.tobytes().decode("utf-8", "replace")
            code = np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)
            ends = np.concatenate([[0], np.cumsum((part & 0xC0) != 0x80)])[o - o[0]]
            if ends[-1] != len(code):  # bytes that are no UTF-8
                texts = [part[x - o[0] : y - o[0]].tobytes().decode("utf-8", "replace") for x, y in zip(o[:-1], o[1:], strict=True)]
                code = np.frombuffer("".join(texts).encode("utf-32-le", "replace"), np.uint32)
                ends = np.concatenate([[0], np.cumsum([len(t) for t in texts])])
            n = len(o) - 1
            row = np.repeat(np.arange(n), np.diff(ends))
            s = np.zeros(len(code) + n + 1, np.uint8)
            s[np.arange(len(code)) + row + 1] = sym[code]
            rows = np.zeros(len(s), np.uint32)
            rows[np.arange(len(code)) + row + 1] = row
            yield at + a, n, s, rows


def _grams(s: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """row << 24 | n-gram of every n-gram."""
    x = s.astype(np.uint32)
    up = rows << np.uint32(24)
    one = (up | x)[s != 0]
    a, b = x[:-1], x[1:]
    two = (np.where(a != 0, up[:-1], up[1:]) | a << np.uint32(8) | b)[(a | b) != 0]
    a, b, c = x[:-2], x[1:-1], x[2:]
    three = (up[1:-1] | a << np.uint32(16) | b << np.uint32(8) | c)[(b != 0)]
    return np.concatenate([one, two, three])


def _summed(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    codes, n = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.argsort(codes, kind="stable")
    codes = codes[order]
    first = np.flatnonzero(np.concatenate([[True], codes[1:] != codes[:-1]]))
    return codes[first], np.add.reduceat(n[order], first)


def profiles(docs: DataFrame, top: int = TOP) -> list[tuple[str, list[int]]]:
    """[(language, n-grams in order of rank)] from rows (doc_id, text, lang) of the training folds.  A task adds up
    counts until it holds ``HELD`` of them."""
    d = narrow(docs, text="string", lang="string").where("lang IS NOT NULL AND text IS NOT NULL")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list] = {}
        size = 0

        def out():
            for lang, parts in held.items():
                codes, n = _summed(parts)
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(codes)), pa.array(codes.astype(np.int32)), pa.array(n)], names=["lang", "gram", "n"])
            held.clear()

        for b in batches:
            for lang in b.column("lang").unique().to_pylist():
                texts = b.filter(pa.compute.equal(b.column("lang"), lang)).column("text")
                for _, _, s, rows in _runs(texts):
                    codes, n = np.unique(_grams(s, rows) & np.uint32(0xFFFFFF), return_counts=True)
                    if not len(codes):
                        continue
                    held.setdefault(lang, []).append((codes, n))
                    size += len(codes)
                    if size > HELD:
                        held.update({k: [_summed(v)] for k, v in held.items()})
                        size = sum(len(v[0][0]) for v in held.values())
                        if size > HELD // 2:
                            yield from out()
                            size = 0
        yield from out()

    counts = d.mapInArrow(lean(count), "lang string, gram int, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))
    got = counts.withColumn("place", place).where(F.col("place") <= top).select("lang", "gram", "place").collect()
    out: dict[str, list[tuple[int, int]]] = {}
    for r in got:
        out.setdefault(r["lang"], []).append((r["place"], r["gram"]))
    return [(lang, [g for _, g in sorted(out[lang])]) for lang in sorted(out)]


class Scorer:
    def __init__(self, learned: list[tuple[str, list[int]]], top: int = TOP):
        self.langs, self.top = [x for x, _ in learned], top
        self.grams = np.unique(np.array([g for _, gs in learned for g in gs] or [0], np.int64))
        self.place = np.full((max(1, len(learned)), len(self.grams)), -1, np.int64)
        for i, (_, gs) in enumerate(learned):
            self.place[i, np.searchsorted(self.grams, gs)] = np.arange(len(gs))

    def run(self, column: pa.Array) -> tuple[list[str], np.ndarray]:
        return self.measure(column)[:2]

    def measure(self, column: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
        """(language, score, number of letters) of each text."""
        langs, score, letters = [UND] * len(column), np.zeros(len(column)), np.zeros(len(column), np.int64)
        if not self.langs:
            return langs, score, letters
        for at, k, s, rows in _runs(column):
            letters[at : at + k] = np.bincount(rows[s != 0], minlength=k)
            key = np.sort(_grams(s, rows))
            if not len(key):
                continue
            first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            n = np.diff(np.concatenate([first, [len(key)]])).astype(np.uint64)
            key = key[first].astype(np.uint64)
            both = np.sort((key >> np.uint64(24)) << np.uint64(56) | ((np.uint64(0xFFFFFFFF) - n) << np.uint64(24)) | key & np.uint64(0xFFFFFF))
            row = (both >> np.uint64(56)).astype(np.int64)
            start = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
            rank = np.arange(len(row)) - np.repeat(start, np.diff(np.concatenate([start, [len(row)]])))
            top = rank < self.top
            row, rank, gram = row[top], rank[top], (both[top] & np.uint64(0xFFFFFF)).astype(np.int64)
            start = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
            i = np.minimum(np.searchsorted(self.grams, gram), len(self.grams) - 1)
            there = self.place[:, i]
            off = np.where((self.grams[i] == gram) & (there >= 0), np.minimum(np.abs(there - rank), self.top), self.top)
            away = np.add.reduceat(off, start, axis=1)
            most = np.diff(np.concatenate([start, [len(row)]])) * self.top
            best = np.argmin(away, axis=0)
            for r, k, v in zip(row[start], best, 1 - away[best, np.arange(len(start))] / most, strict=True):
                langs[at + r], score[at + r] = self.langs[k], v
        return langs, score, letters


def _scored(docs: DataFrame, learned: list[tuple[str, list[int]]], text: str = "text") -> DataFrame:
    """All columns plus lang_pred, score and letters; the names of ``docs`` must not hold these."""
    shared = docs.sparkSession.sparkContext.broadcast(learned)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(shared.value)
        for b in batches:
            lang, score, letters = scorer.measure(b.column(text))
            yield b.append_column("lang_pred", pa.array(lang, pa.string())).append_column("score", pa.array(score)).append_column("letters", pa.array(letters))

    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema]
    return docs.mapInArrow(lean(run), ", ".join([*fields, "lang_pred string", "score double", "letters long"]))


def predict(docs: DataFrame, learned: list[tuple[str, list[int]]]) -> DataFrame:
    """(doc_id, lang_pred, score), one row per document row."""
    return _scored(narrow(docs, doc_id="long", text="string"), learned).select("doc_id", "lang_pred", "score")


def training_rows(docs: DataFrame) -> DataFrame:
    return docs.where(fold("doc_id", 5) != 0)


def thresholds(held: DataFrame, learned: list[tuple[str, list[int]]]) -> dict[str, list[float]]:
    """{language: least score for each power of two of letters} from all rows (text, lang) of the held-out fold;
    what too few of a language reach, all languages give together.  Scores are counted to four places."""
    d = narrow(held, text="string", lang="string").where("lang IS NOT NULL AND text IS NOT NULL")
    cuts = F.sequence(F.lit(2), F.greatest(F.lit(2), F.ceil(F.log2(F.length("text") + F.lit(1))).cast("int")))
    begun = d.select("lang", "text", F.explode(cuts).alias("k")).select("lang", F.expr("left(text, int(power(2, least(k, 30))))").alias("text"))
    got = _scored(begun, learned).where("letters > 0").select("lang", F.floor(F.log2("letters")).cast("int").alias("size"), F.round(F.col("score") * PLACES).cast("int").alias("score"))
    got = got.groupBy("size", "lang", "score").agg(F.count("*").alias("n"))
    rows = got.rollup("size", "lang").agg((F.percentile("score", 0.5, F.col("n")) / PLACES).alias("m"), F.sum("n").alias("n"), F.grouping_id().alias("g")).where(F.col("n") >= LEAST_HELD).collect()
    both, own = {r["size"]: r["m"] for r in rows if r["g"] == 1}, {(r["lang"], r["size"]): r["m"] for r in rows if r["g"] == 0}
    out = {}
    for lang, _ in learned:
        m = {k: own.get((lang, k), both.get(k)) for k in range(CLASSES) if (lang, k) in own or k in both}
        if m:
            out[lang] = [SHARE * m[max((x for x in m if x <= k), default=min(m))] for k in range(CLASSES)]
    return out


def keep(docs: DataFrame, learned: list[tuple[str, list[int]]], min_score: float = 0.02) -> DataFrame:
    """The documents in a learned language: those with letters whose score reaches ``min_score`` and the
    threshold of their language and length, which the held-out fold of ``docs`` gives."""
    least = thresholds(docs.where(fold("doc_id", 5) == 0), learned)
    names = [f"_c{i}" for i in range(len(docs.columns))]
    text = next(n for n, c in zip(names, docs.columns, strict=True) if c == "text")
    out = _scored(docs.toDF(*names), learned, text)
    size = F.least(F.floor(F.log2(F.greatest("letters", F.lit(1)))), F.lit(CLASSES - 1)).cast("int")
    least_score = F.lit(min_score)
    for lang, t in least.items():
        least_score = F.when(F.col("lang_pred") == lang, F.greatest(F.lit(min_score), F.get(F.array(*[F.lit(x) for x in t]), size))).otherwise(least_score)
    return out.where((F.col("lang_pred") != UND) & (F.col("score") >= least_score)).select(*[F.col(n).alias(c) for n, c in zip(names, docs.columns, strict=True)])


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    docs = table(spark, sf_dir, "documents")
    out = predict(docs, profiles(training_rows(docs)))
    return out.select("doc_id", (fold("doc_id", 5) == 0).alias("held_out"), "lang_pred", "score")
