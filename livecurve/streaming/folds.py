"""Folds over streams with kept state: the counter ladder and the fixed-size sampler."""

from __future__ import annotations

import pickle

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.state import GroupStateTimeout

from ..functions.hashing import FACTORS, WIDTH
from ..operators import ladder, sampling

_STATE = "data binary"


def ladder_values(stream: DataFrame, d: int = 1000, b: int = 8, max_counters: int = 50) -> DataFrame:
    """The value stream of rows (workload, pos, t, h, evict_at): a batch closes after ``d`` accesses; what is
    open, and the counters, are the state of the workload."""

    def run(key, frames, state):
        fold, held, n = pickle.loads(state.get[0]) if state.exists else (ladder.Fold(b, None, max_counters), None, 0)
        parts = [] if held is None else [held]
        rows = pd.concat([*parts, *frames], ignore_index=True).sort_values("pos", kind="stable").reset_index(drop=True)
        out = []
        while len(rows) >= d:
            now, rows = rows.iloc[:d], rows.iloc[d:].reset_index(drop=True)
            n += 1
            h = now["h"].to_numpy(np.int64)
            rest = h & ((1 << (WIDTH - b)) - 1)
            rank = np.array([WIDTH - b + 1 - int(x).bit_length() for x in rest])
            t_end = int(now["t"].max())
            for c, k0, i0, k1, i1 in fold.step(n, t_end, h >> (WIDTH - b), rank, now["evict_at"].to_numpy(np.int64)):
                out.append((key[0], n, t_end, d, c, fold.value(k0, i0) if k0 else 0.0, fold.value(k1, i1) if k1 else 0.0))
        state.update((pickle.dumps((fold, rows, n)),))
        yield pd.DataFrame(out, columns=["workload", "batch", "t_end", "n", "counter", "pre", "post"])

    return stream.groupBy("workload").applyInPandasWithState(run, ladder.VALUES, _STATE, "append", GroupStateTimeout.NoTimeout)


def sampled_histogram(stream: DataFrame, s_max: int = 8192, rate0: float = 0.1) -> DataFrame:
    """Running histograms (workload, bucket, n) of the fixed-size sample, replaced at every trigger."""

    def run(key, frames, state):
        s = pickle.loads(state.get[0]) if state.exists else sampling.Sampler(s_max, int(rate0 * FACTORS))
        rows = pd.concat(list(frames), ignore_index=True).sort_values("pos", kind="stable")
        for r in rows.itertuples():
            if r.factor < int(rate0 * FACTORS):
                s.access(int(r.pos), int(r.t), r.key, int(r.factor), int(r.evict_at))
        state.update((pickle.dumps(s),))
        yield pd.DataFrame({"workload": key[0], "bucket": pd.array(list(s.hist), "Int64"), "n": list(s.hist.values())})

    return stream.groupBy("workload").applyInPandasWithState(run, "workload string, bucket long, n double", _STATE, "update", GroupStateTimeout.NoTimeout)
