"""Reading tables, cutting lineage, and small shared columns."""

from __future__ import annotations

import string
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.session import reach
from ..plans.ordered import shared_dir


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return reach(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def narrow(df: DataFrame, **types: str) -> DataFrame:
    """Only the named columns, cast; whatever else the input has cannot clash afterwards."""
    return df.select(*[F.col(c).cast(t).alias(c) for c, t in types.items()])


def cut(df: DataFrame, what: str = "cut") -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it again: lineage ends there and lost
    executors lose nothing.  The files go with ``drop_cut`` or when the driver ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/livecurve/{what}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(p)
    out = spark.read.schema(df.schema).parquet(path)
    out.cut_path = path
    return out


def drop_cut(*dfs: DataFrame) -> None:
    """Remove the files of cuts that no later result reads."""
    for df in dfs:
        spark, path = df.sparkSession, df.cut_path
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def ascii_lower(c: Column) -> Column:
    return F.translate(c, string.ascii_uppercase, string.ascii_lowercase)


def fold(doc_id: Column | str, k: int) -> Column:
    """crc32 of the id as text, modulo k; a null id counts as the empty text."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.pmod(F.crc32(F.coalesce(c.cast("string"), F.lit("")).cast("binary")), F.lit(k))
