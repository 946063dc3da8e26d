"""SQL forms: inlined scalar functions, sketch functions over bytes, and table functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import WIDTH
from ..operators import layouts
from .session import reach


def register(spark: SparkSession) -> None:
    """nlz(h, b), reg_of(h, b), sigma(b) are inlined by the optimizer; sketch_count(bytes, at) and the
    aggregates expiring_sketch(h, evict_at), sketch_merge_agg(bytes) are for cells already aggregated;
    miss_curve(TABLE(distances) PARTITION BY workload ORDER BY distance) is a table function."""
    reach(spark)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION reg_of(h BIGINT, b INT) RETURNS BIGINT RETURN CAST(floor(h / power(2, {WIDTH} - b)) AS BIGINT)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION nlz(h BIGINT, b INT) RETURNS INT RETURN {WIDTH} - b - CASE WHEN h % CAST(power(2, {WIDTH} - b) AS BIGINT) = 0 THEN 0 ELSE length(bin(h % CAST(power(2, {WIDTH} - b) AS BIGINT))) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sigma(b INT) RETURNS DOUBLE RETURN 1.04 / sqrt(power(2, b))")
    spark.udf.register("sketch_count", _count())
    spark.udf.register("expiring_sketch", _build())
    spark.udf.register("sketch_merge_agg", _merge())
    spark.udtf.register("miss_curve", _miss_curve())


def _count():
    @F.pandas_udf("double")
    def sketch_count(data: pd.Series, at: pd.Series) -> pd.Series:
        import numpy as np

        from livecurve.operators.ladder import Fold

        out = []
        for d, t in zip(data, at, strict=True):
            reg, rank, end, b = layouts.unpack(bytes(d))
            f = Fold(b)
            cells = np.zeros((1 << b, f.width), np.int64)
            np.maximum.at(cells, (reg, rank.astype(int) - 1), end)
            out.append(f.count(cells, t))
        return pd.Series(out)

    return sketch_count


def _packed(pairs, b: int = 12) -> bytes:
    import numpy as np

    cells: dict = {}
    for reg, rank, end in pairs:
        cells[reg, rank] = max(cells.get((reg, rank), end), end)
    keys = sorted(cells)
    return layouts.pack(np.array([k[0] for k in keys]), np.array([k[1] for k in keys]), np.array([cells[k] for k in keys]), b)


def _build():
    @F.pandas_udf("binary")
    def expiring_sketch(h: pd.Series, evict_at: pd.Series) -> bytes:
        b, low = 12, (1 << (WIDTH - 12)) - 1
        return _packed(((int(x) >> (WIDTH - b), WIDTH - b - (int(x) & low).bit_length() + 1, int(e)) for x, e in zip(h, evict_at, strict=True)), b)

    return expiring_sketch


def _merge():
    @F.pandas_udf("binary")
    def sketch_merge_agg(data: pd.Series) -> bytes:
        all_, b = [], 12
        for d in data:
            reg, rank, end, b = layouts.unpack(bytes(d))
            all_ += zip(reg.tolist(), rank.tolist(), end.tolist(), strict=True)
        return _packed(all_, b)

    return sketch_merge_agg


def _miss_curve():
    from pyspark.sql.functions import udtf

    @udtf(returnType="workload string, cache_size bigint, hits bigint, accesses bigint")
    class MissCurve:
        def __init__(self):
            self.workload, self.n, self.count = None, 0, {}

        def eval(self, row):
            self.workload, self.n = row["workload"], self.n + 1
            if row["distance"] is not None:
                self.count[row["distance"]] = self.count.get(row["distance"], 0) + 1

        def terminate(self):
            hits = 0
            for d in sorted(self.count):
                hits += self.count[d]
                yield self.workload, d, hits, self.n

    return MissCurve
