"""A uniform shuffle into shards of exact sizes by a hypergeometric communication matrix.

The law is ``rows``: shard counts differ by one at most.  How many rows each input partition sends to each
shard is drawn first, exactly as a uniform permutation of all rows would have it (multivariate
hypergeometric draws, partition by partition, from what the shards still lack).  A partition then permutes
its rows at random and deals them out by its row of the matrix; after the exchange every shard permutes
what it got, and the place is the row's ``slot``.  Only a count per partition reaches the driver.

A shard's permutation is cut into buckets by a hash, so no task holds a whole shard.  The partition number
of a row is written down once, so a retried task cannot change it.

Edge cases: a null text has size 1 and crc32 0; repeated rows are separate rows; null ids are rows like
others; empty tables give no rows.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, drop_cut, narrow

SHARDS = 16


def hypergeometric(rng: np.random.Generator, good: int, bad: int, draws: int) -> int:
    """How many of ``draws`` from good + bad are good; numpy's sampler below its limit of 10^9, beyond it
    ratio-of-uniforms rejection on log-gamma (exact to double precision)."""
    total = good + bad
    if total < 1_000_000_000:
        return int(rng.hypergeometric(good, bad, draws)) if draws else 0
    low, high = max(0, draws - bad), min(good, draws)
    if low >= high:
        return low
    mean = draws * good / total
    spread = math.sqrt(max(1e-9, mean * (bad / total) * (total - draws) / (total - 1)) + 0.5)
    mode = min(high, max(low, (draws + 1) * (good + 1) // (total + 2)))
    log = lambda k: -(math.lgamma(k + 1) + math.lgamma(good - k + 1) + math.lgamma(draws - k + 1) + math.lgamma(bad - draws + k + 1))
    top, width = log(mode), 1.7155277699214135 * spread + 0.8989161620588988
    while True:
        u, v = rng.random(), rng.random()
        if u == 0:
            continue
        k = math.floor(mean + 0.5 + width * (v - 0.5) / u)
        if low <= k <= high and 2 * math.log(u) <= log(k) - top:
            return k


def communication_matrix(sizes: list[int], capacity: list[int], seed: int = 11) -> list[list[int]]:
    """Rows: partitions; columns: shards; sums: ``sizes`` and ``capacity``."""
    rng = np.random.Generator(np.random.PCG64(seed))
    left, out = list(capacity), []
    for n in sizes:
        row, rest = [], sum(left)
        for c in left:
            k = hypergeometric(rng, c, rest - c, n)
            row.append(k)
            rest, n = rest - c, n - k
        left = [a - b for a, b in zip(left, row, strict=True)]
        out.append(row)
    return out


def assign(rows: DataFrame, shards: int = SHARDS, seed: int = 11, bucket_rows: int = 200_000) -> DataFrame:
    """``rows`` with ``shard`` and ``slot``.  Its columns travel along, so pass what is wanted only."""
    names = rows.columns
    kept = rows.toDF(*[f"_c{i}" for i in range(len(names))])
    spark = rows.sparkSession
    kept = cut(kept.withColumn("_p", F.spark_partition_id()).withColumn("_m", F.monotonically_increasing_id()), "op2-rows")
    sizes = [(r["_p"], r["n"]) for r in kept.groupBy("_p").agg(F.count("*").alias("n")).orderBy("_p").collect()]
    total = sum(n for _, n in sizes)
    capacity = [total // shards + (i < total % shards) for i in range(shards)]
    matrix = communication_matrix([n for _, n in sizes], capacity, seed)
    ends = spark.createDataFrame([(p, [int(x) for x in np.cumsum(row)]) for (p, _), row in zip(sizes, matrix, strict=True)] , "_p int, _ends array<long>")
    first = F.row_number().over(Window.partitionBy("_p").orderBy(F.xxhash64(F.lit(seed), "_m"), "_m"))
    shard = sum((F.col("_k") > F.get("_ends", F.lit(i))).cast("int") for i in range(shards - 1)) if shards > 1 else F.lit(0)
    buckets = max(4, -(-total // (shards * bucket_rows)))
    again = F.xxhash64(F.lit(seed + 1), "_m")
    dealt = kept.withColumn("_k", first).join(ends, "_p").withColumn("shard", shard).withColumn("_h", again).withColumn("_b", F.pmod("_h", F.lit(buckets))).drop("_ends", "_k", "_p")
    dealt = cut(dealt, "op2-dealt")
    counts = dealt.groupBy("shard", "_b").agg(F.count("*").alias("_n"))
    upto = Window.partitionBy("shard").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select("shard", "_b", F.coalesce(F.sum("_n").over(upto), F.lit(0)).alias("_from"))
    place = F.row_number().over(Window.partitionBy("shard", "_b").orderBy("_h", "_m"))
    out = dealt.withColumn("_r", place).join(counts, ["shard", "_b"]).withColumn("slot", (F.col("_from") + F.col("_r") - 1).cast("long"))
    drop_cut(kept)
    return out.select(*[F.col(f"_c{i}").alias(n) for i, n in enumerate(names)], "shard", "slot")


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS, seed: int = 11) -> None:
    """Shuffle whole rows and write them, one folder a shard, in slot order within each file."""
    out = assign(docs, shards, seed)
    out.repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    d = narrow(table(spark, sf_dir, "documents"), doc_id="long", text="string")
    d = d.select("doc_id", (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"), F.crc32(F.coalesce("text", F.lit("")).cast("binary")).alias("text_crc32"))
    return assign(d).select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
