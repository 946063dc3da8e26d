"""Layouts of expiring sketches: dense, linked, direct; and their bytes.

A serialised sketch is a header (magic, version, precision, number of cells) and its linked cells as
(register, rank, expiry) columns.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hashing

MAGIC, VERSION = b"LCSK", 1


def to_linked(sk: DataFrame, by: list[str] | None = None, axis: str = "reg") -> DataFrame:
    """Drops cells that no instant can read: along a register, a cell whose expiry is not later than that of
    some higher rank.  ``axis="rank"`` keeps the same cells, ordered within ranks."""
    by = by or ["workload"]
    higher = Window.partitionBy(*by, "reg").orderBy(F.desc("rank")).rowsBetween(Window.unboundedPreceding, -1)
    kept = sk.withColumn("_over", F.max("evict_at").over(higher)).where(F.col("_over").isNull() | (F.col("_over") < F.col("evict_at"))).drop("_over")
    if axis == "rank":
        return kept.withColumn("slot", F.row_number().over(Window.partitionBy(*by, "rank").orderBy("reg")))
    return kept


def rows(linked: DataFrame, by: list[str] | None = None) -> DataFrame:
    """One row a register: its cells by rising rank."""
    by = by or ["workload"]
    return linked.groupBy(*by, "reg").agg(F.array_sort(F.collect_list(F.struct("rank", "evict_at"))).alias("cells"))


def direct(df: DataFrame, by: list[str] | None = None) -> DataFrame:
    """The exact table of hashes and latest expiries, for small workloads."""
    by = by or ["workload"]
    return df.groupBy(*by, "h").agg(F.max("evict_at").alias("evict_at"))


def promote(table: DataFrame, b: int = 12, by: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """(rows that stay direct, cells of those that became as large as a dense sketch: 12 bytes an entry against
    4 a cell)."""
    by = by or ["workload"]
    limit = (1 << b) * (64 - b) * 4 // 12
    n = table.groupBy(*by).agg(F.count("*").alias("_n"))
    t = table.join(n, by)
    big = t.where(F.col("_n") >= limit)
    cells = big.select(*by, hashing.register(F.col("h"), b).alias("reg"), hashing.rank(F.col("h"), b).alias("rank"), "evict_at").groupBy(*by, "reg", "rank").agg(F.max("evict_at").alias("evict_at"))
    return t.where(F.col("_n") < limit).drop("_n"), cells


def pack(reg: np.ndarray, rank: np.ndarray, evict_at: np.ndarray, b: int) -> bytes:
    head = MAGIC + bytes([VERSION, b]) + len(reg).to_bytes(4, "little")
    return head + reg.astype("<u4").tobytes() + rank.astype("<u1").tobytes() + evict_at.astype("<i8").tobytes()


def unpack(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    if data[:4] != MAGIC or data[4] != VERSION:
        raise ValueError("not a sketch of this version")
    b, n, at = data[5], int.from_bytes(data[6:10], "little"), 10
    reg, rank = np.frombuffer(data, "<u4", n, at), np.frombuffer(data, "<u1", n, at + 4 * n)
    return reg, rank, np.frombuffer(data, "<i8", n, at + 5 * n), b


def serialise(linked: DataFrame, b: int = 12) -> DataFrame:
    """(workload, sketch): a sketch has at most 2^b * (61 - b) cells, so a group is bounded."""

    def run(pdf):
        out = pdf[["workload"]].iloc[:1].copy()
        out["sketch"] = [pack(pdf["reg"].to_numpy(), pdf["rank"].to_numpy(), pdf["evict_at"].to_numpy(), b)]
        return out

    return linked.select("workload", "reg", "rank", "evict_at").groupBy("workload").applyInPandas(run, "workload string, sketch binary")


def parse(packed: DataFrame) -> DataFrame:
    import pandas as pd

    def run(batches):
        for pdf in batches:
            for w, s in zip(pdf["workload"], pdf["sketch"], strict=True):
                reg, rank, end, _ = unpack(bytes(s))
                yield pd.DataFrame({"workload": w, "reg": reg.astype("int32"), "rank": rank.astype("int32"), "evict_at": end})

    return packed.mapInPandas(run, "workload string, reg int, rank int, evict_at long")


def to_dense(sk: DataFrame, b: int = 12, t0: int = 0) -> DataFrame:
    """(workload, dense): a 2^b by (61 - b) matrix of 32-bit expiries in seconds after ``t0``, 0 for none."""
    width = hashing.WIDTH + 1 - b

    def run(pdf):
        m = np.zeros((1 << b, width), "<u4")
        sec = np.clip(-(-(pdf["evict_at"].to_numpy(np.float64) - t0) // 1e6), 1, 2**32 - 1)
        m[pdf["reg"].to_numpy(), pdf["rank"].to_numpy() - 1] = sec.astype("u4")
        out = pdf[["workload"]].iloc[:1].copy()
        out["dense"] = [m.tobytes()]
        return out

    return sk.select("workload", "reg", "rank", "evict_at").groupBy("workload").applyInPandas(run, "workload string, dense binary")
