"""Running sums and dense positions over orders too long for one task, as plain plans.

A window over a whole log puts it into one task.  Here the span of the ordering column is cut into ``SLOTS``
slots a group; the sums of earlier slots come from a table with a row per (group, slot), made by partial
aggregation, and the window runs inside a slot.  Only rows of one instant cannot be told apart by slots.
What several parts of a plan read (a trace, a sample, deaths) is written once and read again.
"""

from __future__ import annotations

import tempfile
import uuid
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SLOTS = 1024


def shared_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir; where none is set, a temporary one, on a local master only."""
    sc = spark.sparkContext
    where = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    if not where:
        have = sc._jsc.sc().getCheckpointDir()
        if have.isEmpty():
            if not sc.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that all nodes share")
            sc.setCheckpointDir(tempfile.mkdtemp(prefix="livecurve-"))
            have = sc._jsc.sc().getCheckpointDir()
        where = have.get()
    return where.rstrip("/")


def kept(df: DataFrame) -> DataFrame:
    """A result that several parts of a plan read, computed once and written to the shared folder: the plan stays
    as small as what follows, and lost executors lose nothing.  The files go when the driver ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/livecurve/{uuid.uuid4().hex}"
    df.write.parquet(path)
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(p)
    return spark.read.schema(df.schema).parquet(path)


def meet(a: DataFrame, b: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    """A join on keys that may be null; the key columns of ``a`` stay."""
    b = b.select(*[F.col(c).alias(f"_on_{c}") for c in on], *[c for c in b.columns if c not in on])
    same = reduce(Column.__and__, [F.col(c).eqNullSafe(F.col(f"_on_{c}")) for c in on])
    return a.join(b, same, how).drop(*[f"_on_{c}" for c in on])


def bounds(df: DataFrame, group: list[str], at: str, slots: int = SLOTS) -> DataFrame:
    """(group..., _lo, _hi, _width): the span of ``at`` and the width of its slots; a row a group."""
    b = df.groupBy(*group).agg(F.min(at).alias("_lo"), F.max(at).alias("_hi"))
    return b.withColumn("_width", F.expr(f"(_hi - _lo) div {slots} + 1"))


def slot(at: str) -> Column:
    return F.expr(f"({at} - _lo) div _width").alias("_slot")


def before(df: DataFrame, group: list[str], sums: dict[str, Column]) -> DataFrame:
    """(group..., _slot, sums...): sums over the earlier slots of rows that carry ``_slot``."""
    each = df.groupBy(*group, "_slot").agg(*[F.sum(c).alias(n) for n, c in sums.items()])
    earlier = Window.partitionBy(*group).orderBy("_slot").rowsBetween(Window.unboundedPreceding, -1)
    return each.select(*group, "_slot", *[F.coalesce(F.sum(n).over(earlier), F.lit(0)).alias(n) for n in sums])


def running_sums(df: DataFrame, group: list[str], at: str, order: list[str], sums: dict[str, Column], slots: int = SLOTS) -> DataFrame:
    """Adds each of ``sums`` over the rows of the group up to and including each row; ``order`` begins with
    ``at``, a long column."""
    placed = meet(df, bounds(df, group, at, slots), group).withColumn("_slot", slot(at)).drop("_lo", "_hi", "_width")
    base = before(placed, group, {f"_b_{n}": c for n, c in sums.items()})
    inner = Window.partitionBy(*group, "_slot").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    here = placed.select("*", *[F.sum(c).over(inner).alias(f"_h_{n}") for n, c in sums.items()])
    out = meet(here, base, [*group, "_slot"])
    out = out.select("*", *[(F.col(f"_h_{n}") + F.col(f"_b_{n}")).alias(n) for n in sums])
    return out.drop("_slot", *[f"_{k}_{n}" for k in "hb" for n in sums])


def positions(df: DataFrame, group: list[str], at: str, order: list[str], out: str = "pos", slots: int = SLOTS) -> DataFrame:
    """Dense positions from 1 within each group."""
    return running_sums(df, group, at, order, {out: F.lit(1).cast("long")}, slots)
