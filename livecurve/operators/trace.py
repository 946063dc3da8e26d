"""Access logs in canonical form: (workload, pos, t, key, h, factor, op, ttl_us, evict_at, size).

Times are integer microseconds.  An object is live while ``evict_at > t``; no lifetime means the largest
long.  Positions are dense from 1 in each workload and break ties of time.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hashing
from ..plans import ordered

NEVER = 9223372036854775807
SECOND = 1_000_000


@dataclass(frozen=True)
class TraceSpec:
    """SQL expressions over a table."""

    workload: str
    key: str
    t: str
    ties: tuple[str, ...]
    op: str = "'get'"
    size: str = "1"
    extra: tuple[str, ...] = field(default=())


def canonical(df: DataFrame, spec: TraceSpec, hash_fn: str = "md5_60") -> DataFrame:
    cols = [("workload", spec.workload, "string"), ("t", spec.t, "bigint"), ("key", spec.key, "string"), ("op", spec.op, "string"), ("size", spec.size, "bigint")]
    d = df.where(f"({spec.key}) IS NOT NULL AND ({spec.t}) IS NOT NULL")
    d = d.select(*[F.expr(e).cast(k).alias(n) for n, e, k in cols], *[F.expr(x).alias(f"tie{i}") for i, x in enumerate(spec.ties)], *[F.col(x) for x in spec.extra])
    return hashing.with_hash(d, hash_fn)


def ties(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c.startswith("tie")]


def sequence(df: DataFrame, how: str = "range") -> DataFrame:
    """Adds ``pos``.  ``range`` numbers within slots of time, however long a workload; ``window`` takes a whole
    workload into one task and suits short ones."""
    order = ["t", *ties(df)]
    if how == "range":
        out = ordered.positions(df, ["workload"], "t", order)
    else:
        out = df.withColumn("pos", F.row_number().over(Window.partitionBy("workload").orderBy(*order)).cast("long"))
    return out.drop(*ties(df))


def reads(tr: DataFrame) -> DataFrame:
    return tr.where("op = 'get'")


def between(tr: DataFrame, start: int, end: int) -> DataFrame:
    return tr.where((F.col("t") >= start) & (F.col("t") < end))


def only_keys(tr: DataFrame, keys: DataFrame) -> DataFrame:
    return tr.join(keys.select("workload", "key").distinct(), ["workload", "key"], "left_semi")


def published_mix(times: int = 1) -> Column:
    """Lifetimes in microseconds with 27 % under an hour, 50 % under 12 hours, 90 % under 5 days, by key."""
    u = F.pmod(F.col("h"), F.lit(100))
    part = lambda base, width, low, of: F.lit(base) + F.floor(F.lit(width) * (u - low) / F.lit(of))
    sec = F.when(u < 27, part(60, 3540, 0, 27)).when(u < 50, part(3600, 39600, 27, 23)).when(u < 90, part(43200, 388800, 50, 40)).otherwise(part(432000, 777600, 90, 10))
    return (sec * times * SECOND).cast("long")


def short_mix() -> Column:
    """90 % at most ten minutes, the rest an hour."""
    u = F.pmod(F.col("h"), F.lit(100))
    return F.when(u < 90, (F.lit(60) + 6 * u) * SECOND).otherwise(F.lit(3600 * SECOND)).cast("long")


def long_mix() -> Column:
    """62 % a day, 36 % a fortnight, the rest an hour."""
    u = F.pmod(F.col("h"), F.lit(100))
    return F.when(u < 62, F.lit(24)).when(u < 98, F.lit(336)).otherwise(F.lit(1)).cast("long") * (3600 * SECOND)


def by_class(column: str, classes: dict[str, int | None]) -> Column:
    """Lifetimes in seconds by the value of a column, from a literal map; unlisted values never expire."""
    listed = {k: v for k, v in classes.items() if v is not None}
    table = F.create_map(*[x for k, v in listed.items() for x in (F.lit(k), F.lit(v).cast("long"))])
    return F.element_at(table, F.col(column)) * SECOND


def assign_ttl(tr: DataFrame, policy: str | Column | int | None, times: int = 1) -> DataFrame:
    """``mix``, ``short``, ``long``, a number of seconds, a column of microseconds, or None."""
    if isinstance(policy, Column):
        ttl = policy
    elif isinstance(policy, str):
        ttl = {"mix": lambda: published_mix(times), "short": short_mix, "long": long_mix}[policy]()
    else:
        ttl = F.lit(None if policy is None else policy * SECOND)
    return tr.withColumn("ttl_us", ttl.cast("long"))


def _end(ttl: str = "ttl_us") -> Column:
    return F.when(F.col(ttl).isNull(), F.lit(NEVER)).otherwise(F.col("t") + F.col(ttl))


def evict_at(tr: DataFrame, policy: str = "on_access", et_rule: str = "latest") -> DataFrame:
    """``on_access`` renews the lifetime at each access, ``on_write`` at each set, ``on_insert`` only when the
    object is absent or lapsed.  ``running_max`` keeps the largest instant a key has had so far."""
    own = Window.partitionBy("workload", "key").orderBy("pos")
    if policy == "on_access":
        out = tr.withColumn("evict_at", _end())
    elif policy == "on_write":
        end = F.last(F.when(F.col("op") == "set", _end()), ignorenulls=True).over(own.rowsBetween(Window.unboundedPreceding, 0))
        out = tr.withColumn("evict_at", F.coalesce(end, _end()))
    elif policy == "on_insert":
        out = _on_insert(tr)
    else:
        raise ValueError(policy)
    if et_rule == "running_max":
        out = out.withColumn("evict_at", F.max("evict_at").over(own.rowsBetween(Window.unboundedPreceding, 0)))
    return out


def _on_insert(tr: DataFrame) -> DataFrame:
    """A fold per key; rows come in order of the key's accesses and the state is one number."""
    import pyarrow as pa

    def run(batches):
        last, end = None, -1
        for b in batches:
            ends = []
            for w, k, t, ttl in zip(*(b.column(c).to_pylist() for c in ("workload", "key", "t", "ttl_us")), strict=True):
                if (w, k) != last or end <= t:
                    end = NEVER if ttl is None else t + ttl
                last = (w, k)
                ends.append(end)
            yield b.append_column("evict_at", pa.array(ends, pa.int64()))

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in tr.schema) + ", evict_at long"
    return tr.repartition("workload", "key").sortWithinPartitions("workload", "key", "pos").mapInArrow(run, schema)


def round_evict(tr: DataFrame, seconds: int) -> DataFrame:
    """Expiries to the nearest multiple of ``seconds``."""
    f = seconds * SECOND
    near = F.floor((F.col("evict_at") + f // 2) / F.lit(f)).cast("long") * f
    return tr.withColumn("evict_at", F.when(F.col("evict_at") == NEVER, F.col("evict_at")).otherwise(near))


def attach_ttl_asof(tr: DataFrame, direction: str = "backward") -> DataFrame:
    """Lifetimes of reads from the writes of their key: the latest before, or the latest at all (``any``)."""
    if direction == "backward":
        own = Window.partitionBy("workload", "key").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
        ttl = F.last(F.when(F.col("op") == "set", F.col("ttl_us")), ignorenulls=True).over(own)
        return tr.withColumn("ttl_us", ttl)
    last = tr.where("op = 'set'").groupBy("workload", "key").agg(F.max_by("ttl_us", "pos").alias("_ttl"))
    return tr.join(last, ["workload", "key"], "left").withColumn("ttl_us", F.col("_ttl")).drop("_ttl")


def with_size(tr: DataFrame, catalogue: DataFrame, on: str, size: str) -> DataFrame:
    """Sizes from a catalogue; the join is left to the optimizer, which broadcasts small ones."""
    c = catalogue.select(F.col(on).cast("string").alias("key"), F.col(size).cast("long").alias("_size"))
    return tr.join(c, "key", "left").withColumn("size", F.coalesce("_size", "size")).drop("_size")


def et_regressions(tr: DataFrame) -> DataFrame:
    """Per workload: accesses whose expiry lies before the key's previous one."""
    own = Window.partitionBy("workload", "key").orderBy("pos")
    back = (F.col("evict_at") < F.lag("evict_at").over(own)).cast("int")
    return tr.select("workload", F.coalesce(back, F.lit(0)).alias("back")).groupBy("workload").agg(F.sum("back").alias("regressions"), F.count("*").alias("accesses"))
