"""Reading and writing logs, sketches and value streams."""

from __future__ import annotations

import struct

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from ..operators.trace import TraceSpec, canonical

RECORD = struct.Struct("<qQqi")  # time, key hash, lifetime (-1: none), size


def read_trace(spark: SparkSession, path: str, spec: TraceSpec) -> DataFrame:
    return canonical(spark.read.parquet(path), spec)


def read_log(spark: SparkSession, path: str, fmt: str, schema: StructType | str, **options) -> DataFrame:
    """CSV or JSON with a given schema; nothing is inferred."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def stream_trace(spark: SparkSession, path: str, schema: StructType | str, fmt: str = "parquet", max_files: int = 1) -> DataFrame:
    return spark.readStream.format(fmt).schema(schema).option("maxFilesPerTrigger", max_files).load(path)


def write_snapshots(sk: DataFrame, path: str, t_end: str = "t_end", mode: str = "append") -> None:
    """Sketch cells by workload and day."""
    day = F.date_format(F.timestamp_micros(F.col(t_end)), "yyyy-MM-dd")
    sk.withColumn("day", day).write.mode(mode).partitionBy("workload", "day").parquet(path)


def write_values(values: DataFrame, path: str, mode: str = "append") -> None:
    write_snapshots(values, path, "t_end", mode)


class _Part(InputPartition):
    def __init__(self, path: str, start: int, records: int):
        self.path, self.start, self.records = path, start, records


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.split = options["path"], int(options.get("recordsPerSplit", 1_000_000))

    def partitions(self):
        import os

        n = os.path.getsize(self.path) // RECORD.size
        return [_Part(self.path, a, min(self.split, n - a)) for a in range(0, max(n, 1), self.split)]

    def read(self, part):
        import numpy as np
        import pyarrow as pa

        kind = np.dtype([("t", "<i8"), ("h", "<u8"), ("ttl", "<i8"), ("size", "<i4")])
        x = np.fromfile(part.path, kind, part.records, offset=part.start * RECORD.size)
        ttl = pa.array(x["ttl"], mask=x["ttl"] < 0)
        yield pa.RecordBatch.from_arrays([pa.array(x["t"]), pa.array(x["h"].astype("i8")), ttl, pa.array(x["size"].astype("i8"))], names=["t", "h", "ttl_us", "size"])


class PackedTrace(DataSource):
    """Fixed-size binary records; the file must be on a path every node can open."""

    @classmethod
    def name(cls) -> str:
        return "packed_trace"

    def schema(self) -> str:
        return "t long, h long, ttl_us long, size long"

    def reader(self, schema):
        return _Reader(self.options)


def register_binary(spark: SparkSession) -> None:
    spark.dataSource.register(PackedTrace)
