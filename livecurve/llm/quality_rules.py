"""Quality rules kept as a bitmask ledger.

Every rule is evaluated once per document; its failure is one bit of ``fail_mask`` and the figures it
rests on stay beside it.  A policy is a named, versioned set of bits, so a change of policy is a bitwise
test over the ledger, and an ablation is one aggregation of masks: no text is read again.

Edge cases: a null or empty text has zero measurements and fails ``too_few_words``; repeated rows are
judged separately and alike; an empty table gives an empty ledger; further columns are carried by
``apply_policy`` and ignored by ``measure``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import narrow
from .textbytes import SPACE, lean, mix, slices, span_hashes, spans, words

WINDOW = 8
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper")

#: The rules in bit order, as SQL over the measurements (integers only).
RULES = {
    "too_few_words": "n_words < 20",
    "repeated_windows": "100 * n_repeat_words > 30 * n_words",
    "symbols": "100 * n_symbols > 10 * n_words",
    "duplicate_lines": "100 * n_dup_lines > 30 * n_lines",
    "short_words": "word_chars < 2 * n_words",
    "long_words": "word_chars > 20 * n_words",
    "shouting": "100 * n_upper > 60 * word_chars",
}
#: Policies; the last is the one in force.
POLICIES = {
    "base": ("too_few_words", "repeated_windows"),
    "v1": ("too_few_words", "repeated_windows", "symbols", "duplicate_lines", "short_words", "long_words", "shouting"),
}
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True


def policy_mask(policy: str) -> int:
    names = list(RULES)
    return sum(1 << names.index(r) for r in POLICIES[policy])


def _doubled(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Indices of the entries whose key occurs again, and of those that follow an equal one."""
    order = np.argsort(keys, kind="stable")
    k = keys[order]
    same = k[1:] == k[:-1]
    again = np.zeros(len(k), bool)
    again[1:] |= same
    later = order[again]
    again[:-1] |= same
    return order[again], later


def measure_slice(buf: np.ndarray, offs: np.ndarray) -> list[np.ndarray]:
    n = len(offs) - 1
    _, s, e, row, _ = words(buf, offs, lower=False)
    count = lambda rows, w=None: np.bincount(rows, w, minlength=n).astype(np.int64)
    total = lambda mask: np.diff(np.concatenate([[0], np.cumsum(mask)])[offs])
    n_words = count(row)
    word_chars = total((~SPACE[buf]) & ((buf & 0xC0) != 0x80))
    n_symbols = total(_SYMBOL[buf])
    n_upper = total((buf >= 65) & (buf <= 90))
    h = span_hashes(buf, s, e)
    repeat = np.zeros(n, np.int64)
    if len(h) >= WINDOW:
        m = len(h) - WINDOW + 1
        key = np.zeros(m, np.uint64)
        for j in range(WINDOW):
            key = key * np.uint64(0x9E3779B97F4A7C15) + h[j : j + m]
        whole = np.flatnonzero(row[:m] == row[WINDOW - 1 :])
        key = mix(key[whole] + row[whole].astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
        hit = whole[_doubled(key)[0]]
        edge = np.zeros(len(h) + 1, np.int64)
        np.add.at(edge, hit, 1)
        np.add.at(edge, hit + WINDOW, -1)
        repeat = count(row[np.cumsum(edge[:-1]) > 0])
    ls, le, lrow = spans(buf != 10, offs)
    begun = np.zeros(len(buf) + 1, np.int64)
    begun[s + 1] = 1
    begun = np.cumsum(begun)
    full = begun[le] > begun[ls]
    ls, le, lrow = ls[full], le[full], lrow[full]
    key = mix(span_hashes(buf, ls, le) + lrow.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
    dup = count(lrow[_doubled(key)[1]])
    return [n_words, word_chars, n_symbols, dup, repeat, count(lrow), n_upper]


def _measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for at, buf, offs in slices(b.column("text")):
            part = b.slice(at, len(offs) - 1)
            kept = [part.column(i) for i in range(part.num_columns)]
            yield pa.RecordBatch.from_arrays(
                kept + [pa.array(x) for x in measure_slice(buf, offs)], names=[*b.schema.names, *MEASURES]
            )


def fail_mask(prefix: str = "") -> Column:
    return F.expr(" + ".join(f"CASE WHEN {rule} THEN {1 << i}L ELSE 0L END" for i, rule in enumerate(RULES.values())))


def ledger(docs: DataFrame) -> DataFrame:
    """(doc_id, measurements..., fail_mask), one row per document row."""
    d = narrow(docs, doc_id="long", text="string")
    out = d.mapInArrow(lean(_measured), f"doc_id long, text string, {', '.join(f'{m} long' for m in MEASURES)}")
    return out.drop("text").withColumn("fail_mask", fail_mask())


def verdict(book: DataFrame, policy: str = "v1") -> DataFrame:
    """The ledger with ``kept`` under a policy."""
    return book.withColumn("kept", F.col("fail_mask").bitwiseAND(F.lit(policy_mask(policy))) == 0)


def ablation(book: DataFrame, policy: str = "v1") -> DataFrame:
    """Per rule of a policy: documents failing it, and documents that only it rejects.

    One pass over distinct masks (at most 2^rules of them)."""
    mask = policy_mask(policy)
    per = book.groupBy(F.col("fail_mask").bitwiseAND(F.lit(mask)).alias("m")).agg(F.count("*").alias("n"))
    rules = F.explode(F.array(*[F.struct(F.lit(r).alias("rule"), F.lit(1 << i).cast("long").alias("bit")) for i, r in enumerate(RULES) if mask >> i & 1]))
    x = per.select("m", "n", rules.alias("r")).select("m", "n", "r.rule", "r.bit")
    return x.groupBy("rule").agg(
        F.sum(F.when(F.col("m").bitwiseAND(F.col("bit")) != 0, F.col("n")).otherwise(0)).alias("n_failed"),
        F.sum(F.when(F.col("m") == F.col("bit"), F.col("n")).otherwise(0)).alias("n_only"),
        F.bit_or("m").alias("seen_mask"),
    )


def apply_policy(docs: DataFrame, policy: str = "v1") -> DataFrame:
    """The documents that a policy keeps, all their columns unchanged."""
    names = [f"_c{i}" for i in range(len(docs.columns))]
    plain = docs.toDF(*names)
    text = next((n for n, c in zip(names, docs.columns, strict=True) if c == "text"))
    fields = [f"`{n}` {plain.schema[n].dataType.simpleString()}" for n in names]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            b = b.append_column("text", b.column(text).cast(pa.string()))
            for out in _measured(iter([b])):
                yield pa.RecordBatch.from_arrays([c for c, f in zip(out.columns, out.schema.names, strict=True) if f != "text"], names=[f for f in out.schema.names if f != "text"])

    out = plain.mapInArrow(lean(run), ", ".join(fields + [f"{m} long" for m in MEASURES]))
    kept = out.where(fail_mask().bitwiseAND(F.lit(policy_mask(policy))) == 0)
    return kept.select(*[F.col(n).alias(c) for n, c in zip(names, docs.columns, strict=True)])


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    book = verdict(ledger(table(spark, sf_dir, "documents")))
    base = F.col("fail_mask").bitwiseAND(F.lit(policy_mask("base"))) != 0
    return book.select("doc_id", *MEASURES[:5], base.alias("base_failed"), "kept", "n_lines", "n_upper", "fail_mask")


def sql() -> str:
    mask = " + ".join(f"CASE WHEN {rule} THEN {1 << i} ELSE 0 END" for i, rule in enumerate(RULES.values()))
    return rf"""
WITH d AS (
  SELECT doc_id, coalesce(text, '') AS text,
         regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines
  FROM documents),
win AS (
  SELECT doc_id, i, array_to_string(w[i:i+7], ' ') AS k
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - 6)) AS i FROM d WHERE len(w) >= 8)),
twice AS (SELECT doc_id, i FROM win QUALIFY count(*) OVER (PARTITION BY doc_id, k) > 1),
rep AS (
  SELECT doc_id, count(DISTINCT i + j) AS n FROM twice, (SELECT unnest(range(0, 8)) AS j) GROUP BY doc_id),
m AS (
  SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words,
         CAST(length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g')) AS BIGINT) AS word_chars,
         CAST(length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g')) AS BIGINT) AS n_symbols,
         CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
         CAST(coalesce(rep.n, 0) AS BIGINT) AS n_repeat_words,
         CAST(len(lines) AS BIGINT) AS n_lines,
         CAST(length(regexp_replace(text, '[^A-Z]+', '', 'g')) AS BIGINT) AS n_upper
  FROM d LEFT JOIN rep USING (doc_id)),
f AS (SELECT *, CAST({mask} AS BIGINT) AS fail_mask FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
       (fail_mask & {policy_mask("v1")}) = 0 AS kept, n_lines, n_upper, fail_mask
FROM f"""
