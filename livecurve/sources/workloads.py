"""Access logs on the given tables, each a declared projection; lifetimes are assigned by rule."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.session import reach
from ..operators import trace
from ..operators.trace import TraceSpec
from ..plans import ordered

_TS = "unix_micros(CAST({} AS TIMESTAMP))"
_EVENTS = (_TS.format("ts"), ("event_id",))
_LINES = (_TS.format("l_shipdate"), ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice"))

SPECS: dict[str, tuple[str, TraceSpec, int]] = {  # table, projection, factor of the lifetime mix
    "events_user": ("events", TraceSpec("'events_user'", "CAST(user_id AS STRING)", *_EVENTS), 1),
    "events_user_k": ("events", TraceSpec("'events_user_k'", "concat(CAST(user_id AS STRING), ':', get_json_object(props, '$.k'))", *_EVENTS), 1),
    "events_rw": ("events", TraceSpec("'events_rw'", "CAST(user_id AS STRING)", *_EVENTS, "CASE WHEN event_type IN ('signup', 'purchase') THEN 'set' ELSE 'get' END", "CAST(round(coalesce(value, 0) * 100) AS BIGINT)", ("event_type",)), 1),
    "events_by_type": ("events", TraceSpec("event_type", "CAST(user_id AS STRING)", *_EVENTS), 1),
    "events_hot3": ("events", TraceSpec("'events_hot3'", "CASE WHEN event_id % 100 < 47 THEN concat('h', CAST(event_id % 3 AS STRING)) ELSE CAST(user_id AS STRING) END", *_EVENTS), 1),
    "lineitem_part": ("lineitem", TraceSpec("'lineitem_part'", "CAST(l_partkey AS STRING)", *_LINES), 30),
    "lineitem_supp": ("lineitem", TraceSpec("'lineitem_supp'", "CAST(l_suppkey AS STRING)", *_LINES), 30),
    "lineitem_flags": ("lineitem", TraceSpec("concat(l_returnflag, l_linestatus)", "CAST(l_partkey AS STRING)", *_LINES), 30),
    "orders_customer": ("orders", TraceSpec("'orders_customer'", "CAST(o_custkey AS STRING)", _TS.format("o_orderdate"), ("o_orderkey",), extra=("o_orderpriority",)), 30),
    "documents_text": ("documents", TraceSpec("source", "md5(CAST(text AS BINARY))", "doc_id * 1000000", ("doc_id",), size="n_chars", extra=("lang",)), 1),
    "pages_host": ("pages", TraceSpec("'pages_host'", "regexp_extract(url, '://([^/]+)', 1)", "page_id * 1000000", ("page_id",), size="length(html)"), 1),
    "conversations": ("conversations", TraceSpec("'conversations'", "CAST(conv_id AS STRING)", "(turn * 100000000 + conv_id) * 1000000", ("turn", "conv_id"), "coalesce(role, 'get')", "length(text)"), 1),
    "nation_region": ("nation", TraceSpec("'nation_region'", "CAST(n_regionkey AS STRING)", "n_nationkey * 1000000", ("n_nationkey",)), 1),
    "embeddings_label": ("embeddings", TraceSpec("'embeddings_label'", "CAST(label AS STRING)", "vec_id * 1000000", ("vec_id",), size="4 * size(embedding)"), 1),
    "benchmark_once": ("benchmark", TraceSpec("'benchmark_once'", "CAST(item_id AS STRING)", "item_id * 1000000", ("item_id",), size="length(text)"), 1),
}


def load(spark: SparkSession, sf_dir: str, name: str, ttl="mix", policy: str = "on_access", et_rule: str = "latest", how: str = "range") -> DataFrame:
    """The canonical trace ``name`` with positions, lifetimes and expiries."""
    table, spec, times = SPECS[name]
    tr = ordered.kept(trace.sequence(trace.canonical(reach(spark).read.parquet(f"{sf_dir}/{table}.parquet"), spec), how))
    return trace.evict_at(trace.assign_ttl(tr, ttl, times), policy, et_rule)


def replicated(tr: DataFrame, k: int, shift_us: int) -> DataFrame:
    """``k`` copies one after another in time with keys of their own, for scale-up runs."""
    x = tr.crossJoin(F.broadcast(tr.sparkSession.range(k).toDF("copy")))
    x = x.withColumn("key", F.concat("key", F.lit("#"), F.col("copy").cast("string"))).withColumn("t", F.col("t") + F.col("copy") * shift_us)
    from ..functions import hashing

    x = hashing.with_hash(x.drop("h", "factor"))
    n = tr.groupBy("workload").agg(F.max("pos").alias("_n"))
    x = x.join(n, "workload").withColumn("pos", F.col("pos") + F.col("copy") * F.col("_n")).drop("_n", "copy")
    return trace.evict_at(x)
