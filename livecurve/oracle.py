"""The same results in plain SQL (DuckDB's dialect), from the tables up."""

from __future__ import annotations

NEVER = 9223372036854775807
H = 3_600_000_000
_LINE_TIES = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice"

#: trace: (table, workload, key, t, ties, op, size, further columns, factor of the mix)
TRACES = {
    "events_user": ("events", "'events_user'", "CAST(user_id AS VARCHAR)", "epoch_us(ts)", "event_id", "'get'", "1", "", 1),
    "events_user_k": ("events", "'events_user_k'", "CAST(user_id AS VARCHAR) || ':' || json_extract_string(props, '$.k')", "epoch_us(ts)", "event_id", "'get'", "1", "", 1),
    "events_rw": ("events", "'events_rw'", "CAST(user_id AS VARCHAR)", "epoch_us(ts)", "event_id", "CASE WHEN event_type IN ('signup', 'purchase') THEN 'set' ELSE 'get' END", "CAST(round(coalesce(value, 0) * 100) AS BIGINT)", ", event_type", 1),
    "events_by_type": ("events", "event_type", "CAST(user_id AS VARCHAR)", "epoch_us(ts)", "event_id", "'get'", "1", "", 1),
    "events_hot3": ("events", "'events_hot3'", "CASE WHEN event_id % 100 < 47 THEN 'h' || CAST(event_id % 3 AS VARCHAR) ELSE CAST(user_id AS VARCHAR) END", "epoch_us(ts)", "event_id", "'get'", "1", "", 1),
    "lineitem_part": ("lineitem", "'lineitem_part'", "CAST(l_partkey AS VARCHAR)", "epoch_us(l_shipdate)", _LINE_TIES, "'get'", "1", "", 30),
    "lineitem_supp": ("lineitem", "'lineitem_supp'", "CAST(l_suppkey AS VARCHAR)", "epoch_us(l_shipdate)", _LINE_TIES, "'get'", "1", "", 30),
    "lineitem_flags": ("lineitem", "l_returnflag || l_linestatus", "CAST(l_partkey AS VARCHAR)", "epoch_us(l_shipdate)", _LINE_TIES, "'get'", "1", "", 30),
    "orders_customer": ("orders", "'orders_customer'", "CAST(o_custkey AS VARCHAR)", "epoch_us(o_orderdate)", "o_orderkey", "'get'", "1", ", o_orderpriority", 30),
    "documents_text": ("documents", "source", "md5(text)", "doc_id * 1000000", "doc_id", "'get'", "n_chars", ", lang", 1),
    "pages_host": ("pages", "'pages_host'", "regexp_extract(url, '://([^/]+)', 1)", "page_id * 1000000", "page_id", "'get'", "length(html)", "", 1),
    "conversations": ("conversations", "'conversations'", "CAST(conv_id AS VARCHAR)", "(turn * 100000000 + conv_id) * 1000000", "turn, conv_id", "coalesce(role, 'get')", "length(text)", "", 1),
    "nation_region": ("nation", "'nation_region'", "CAST(n_regionkey AS VARCHAR)", "n_nationkey * 1000000", "n_nationkey", "'get'", "1", "", 1),
    "embeddings_label": ("embeddings", "'embeddings_label'", "CAST(label AS VARCHAR)", "vec_id * 1000000", "vec_id", "'get'", "4 * len(embedding)", "", 1),
    "benchmark_once": ("benchmark", "'benchmark_once'", "CAST(item_id AS VARCHAR)", "item_id * 1000000", "item_id", "'get'", "length(text)", "", 1),
}


def mix(times: int = 1) -> str:
    return f"""(CASE WHEN h % 100 < 27 THEN 60 + (3540 * (h % 100)) // 27 WHEN h % 100 < 50 THEN 3600 + (39600 * (h % 100 - 27)) // 23
      WHEN h % 100 < 90 THEN 43200 + (388800 * (h % 100 - 50)) // 40 ELSE 432000 + (777600 * (h % 100 - 90)) // 10 END) * {times} * 1000000"""


SHORT = "CASE WHEN h % 100 < 90 THEN (60 + 6 * (h % 100)) * 1000000 ELSE 3600000000 END"
LONG = "(CASE WHEN h % 100 < 62 THEN 24 WHEN h % 100 < 98 THEN 336 ELSE 1 END) * 3600000000"
BY_TYPE = "CASE event_type WHEN 'click' THEN 3600 WHEN 'view' THEN 600 WHEN 'purchase' THEN 86400 WHEN 'signup' THEN 432000 ELSE NULL END * CAST(1000000 AS BIGINT)"


def raw(name: str, cte: str = "tr0") -> str:
    table, workload, key, t, ties, op, size, extra, _ = TRACES[name]
    return f"""{cte} AS (SELECT *, CAST('0x' || substr(md5(key), 1, 15) AS BIGINT) AS h FROM (
      SELECT {workload} AS workload, {key} AS key, CAST({t} AS BIGINT) AS t, {op} AS op, CAST({size} AS BIGINT) AS size{extra},
             row_number() OVER (PARTITION BY {workload} ORDER BY {t}, {ties}) AS pos FROM {table} WHERE ({key}) IS NOT NULL))"""


def tr(name: str, ttl: str | None = "mix", cte: str = "tr", base: str = "tr0") -> str:
    """CTEs base and ``cte`` with lifetimes and expiries on access."""
    life = {"mix": mix(TRACES[name][8]), "short": SHORT, "long": LONG, None: "NULL"}.get(ttl, ttl)
    return f"""{raw(name, base)},
    {cte} AS (SELECT *, CASE WHEN ttl_us IS NULL THEN {NEVER} ELSE t + ttl_us END AS evict_at, CAST((h >> 20) % 16777216 AS INTEGER) AS factor
      FROM (SELECT *, CAST({life} AS BIGINT) AS ttl_us FROM {base}))"""


def links(src: str = "tr", out: str = "lk") -> str:
    return f"""{out} AS (SELECT *, lag(pos) OVER k AS prev_pos, lag(evict_at) OVER k AS prev_evict_at, lead(pos) OVER k AS next_pos, lead(t) OVER k AS next_t
      FROM {src} WINDOW k AS (PARTITION BY workload, key ORDER BY pos))"""


def death(src: str = "lk", out: str = "dt") -> str:
    return f"""{out} AS (SELECT a.*, least(a.next_pos, g.upto + 1) AS death_pos FROM {src} a
      ASOF LEFT JOIN (SELECT workload, t, max(pos) AS upto FROM {src} GROUP BY ALL) g ON a.workload = g.workload AND a.evict_at > g.t)"""


def dist(aware: bool = True, src: str = "tr", p: str = "", weight: str = "1", own: str = "1") -> str:
    """CTEs lk, dt and dist (workload, pos, distance), prefixed by ``p``."""
    hit = "q.prev_pos IS NOT NULL" + (" AND q.prev_evict_at > q.t" if aware else "")
    end = "j.death_pos" if aware else "coalesce(j.next_pos, 4611686018427387904)"
    return f"""{links(src, p + 'lk')}, {death(p + 'lk', p + 'dt')},
    {p}hits AS (SELECT q.workload, q.pos, CAST(coalesce(sum(CASE WHEN j.pos IS NOT NULL THEN {weight.replace('@', 'j.')} END), 0) + max({own.replace('@', 'q.')}) AS BIGINT) AS distance
      FROM {p}dt q LEFT JOIN {p}dt j ON j.workload = q.workload AND j.pos > q.prev_pos AND j.pos < q.pos AND {end} > q.pos WHERE {hit} GROUP BY 1, 2),
    {p}dist AS (SELECT a.workload, a.pos, distance FROM {src} a LEFT JOIN {p}hits USING (workload, pos))"""


def hist(src: str = "dist", out: str = "hist", bucket: str = "distance") -> str:
    return f"{out} AS (SELECT workload, CAST({bucket} AS BIGINT) AS bucket, CAST(count(*) AS DOUBLE) AS n FROM {src} GROUP BY 1, 2)"


def curve(src: str = "hist", out: str = "curve") -> str:
    return f"""{out} AS (SELECT workload, bucket AS cache_size, 1 - hits / total AS miss_ratio FROM (
      SELECT workload, bucket, sum(n) OVER (PARTITION BY workload ORDER BY bucket) AS hits, (SELECT sum(n) FROM {src} t WHERE t.workload = h.workload) AS total
      FROM {src} h WHERE bucket IS NOT NULL) UNION ALL SELECT DISTINCT workload, CAST(0 AS BIGINT), CAST(1.0 AS DOUBLE) FROM {src})"""


def least(src: str, out: str, tol: str = "0") -> str:
    return f"""{out} AS (SELECT workload, min(cache_size) AS cache_size FROM (SELECT *, min(miss_ratio) OVER (PARTITION BY workload) AS low FROM {src}) WHERE miss_ratio <= low + {tol} + 1e-12 GROUP BY 1)"""


def both_curves(name: str, ttl: str = "mix") -> str:
    return f"""{tr(name, ttl)}, {dist(True, p='w_')}, {hist('w_dist', 'w_hist')}, {curve('w_hist', 'w_curve')},
    {dist(False, p='a_')}, {hist('a_dist', 'a_hist')}, {curve('a_hist', 'a_curve')}"""


def reg(b: int) -> str:
    return f"CAST(h >> {60 - b} AS INTEGER)"


def rank(b: int) -> str:
    rest = f"(h & {(1 << (60 - b)) - 1})"
    return f"CAST({61 - b} - (CASE WHEN {rest} = 0 THEN 0 ELSE length(ltrim(CAST({rest}::BIT AS VARCHAR), '0')) END) AS INTEGER)"


def cells(b: int, src: str = "tr", out: str = "sk", by: str = "workload", end: str = "evict_at") -> str:
    return f"{out} AS (SELECT {by}, {reg(b)} AS reg, {rank(b)} AS rank, max({end}) AS evict_at FROM {src} GROUP BY ALL)"


def estimate(b: int, n: str = "n_regs", inv: str = "inv") -> str:
    m = 1 << b
    a = {16: 0.673, 32: 0.697, 64: 0.709}.get(m, 0.7213 / (1 + 1.079 / m))
    rawv = f"({a * m * m!r} / ({inv} + ({m} - {n})))"
    return f"(CASE WHEN {rawv} <= {2.5 * m!r} AND {m} > {n} THEN {float(m)!r} * ln({float(m)!r} / ({m} - {n})) ELSE {rawv} END)"


def counted(b: int, src: str = "sk", out: str = "est", by: str = "workload", where: str = "true") -> str:
    return f"""{out} AS (SELECT {by}, {estimate(b)} AS estimate FROM (SELECT {by}, count(*) AS n_regs, sum(power(2.0, -rank)) AS inv FROM (
      SELECT {by}, reg, max(rank) AS rank FROM {src} WHERE {where} GROUP BY ALL) GROUP BY ALL))"""


def live(src: str = "lk", out: str = "lv") -> str:
    return f"{out} AS (SELECT * FROM (SELECT workload, key, size, factor, t AS t_from, least(coalesce(next_t, evict_at), evict_at) AS t_to FROM {src}) WHERE t_to > t_from)"


def grid(every: int, src: str = "tr", out: str = "gr") -> str:
    return f"{out} AS (SELECT workload, unnest(range(min(t) // {every} + 1, max(t) // {every} + 2)) * {every} AS t_end FROM {src} GROUP BY workload)"


def footprint(every: int, aware: bool = True, out: str = "fp") -> str:
    """Needs lk, lv and gr."""
    if aware:
        return f"""{out} AS (SELECT g.workload, g.t_end, count(l.key) AS objects, CAST(coalesce(sum(l.size), 0) AS BIGINT) AS bytes FROM gr g
          LEFT JOIN lv l ON l.workload = g.workload AND l.t_from < g.t_end AND l.t_to > g.t_end GROUP BY ALL)"""
    return f"""{out} AS (SELECT g.workload, g.t_end, count(l.key) AS objects, CAST(coalesce(sum(l.size), 0) AS BIGINT) AS bytes FROM gr g
      LEFT JOIN (SELECT workload, key, min(t) AS t, arg_min(size, pos) AS size FROM tr GROUP BY ALL) l ON l.workload = g.workload AND l.t < g.t_end GROUP BY ALL)"""


def peak(src: str = "lv", out: str = "pk") -> str:
    return f"""{out} AS (SELECT workload, CAST(max(o) AS BIGINT) AS objects, CAST(max(b) AS BIGINT) AS bytes FROM (
      SELECT workload, sum(sum(d)) OVER w AS o, sum(sum(d * size)) OVER w AS b FROM (SELECT workload, t_from AS t, 1 AS d, size FROM {src} UNION ALL SELECT workload, t_to, -1, size FROM {src})
      GROUP BY workload, t WINDOW w AS (PARTITION BY workload ORDER BY t)) GROUP BY workload)"""


def sampled(threshold: str, rate: str, aware: bool, p: str = "", src: str = "tr") -> str:
    """CTE {p}hist: of the sample below ``threshold``, distances stretched."""
    return f"""{p}smp AS (SELECT * REPLACE (row_number() OVER (PARTITION BY workload ORDER BY pos) AS pos) FROM {src} WHERE factor < {threshold}),
    {dist(aware, p + 'smp', p)}, {hist(p + 'dist', p + 'hist', f'ceil(distance / {rate})')}"""


def adjusted(rate: str, p: str = "", src: str = "tr", out: str = "adj") -> str:
    return f"""{out} AS (SELECT workload, bucket, sum(n) AS n FROM (SELECT workload, bucket, n FROM {p}hist UNION ALL
      SELECT a.workload, 1, a.n * {rate} - coalesce(g.n, 0) FROM (SELECT workload, count(*) AS n FROM {src} GROUP BY 1) a LEFT JOIN (SELECT workload, sum(n) AS n FROM {p}hist GROUP BY 1) g USING (workload)) GROUP BY ALL)"""


def on_grid(src: str, sizes: str, out: str) -> str:
    """``sizes``: a query of cache_size."""
    return f"""{out} AS (SELECT g.workload, g.cache_size, c.miss_ratio FROM (SELECT w.workload, s.cache_size FROM (SELECT DISTINCT workload FROM {src}) w, ({sizes}) s) g
      ASOF JOIN {src} c ON g.workload = c.workload AND g.cache_size >= c.cache_size)"""


def distance_of(a: str, b: str, step: int, out: str = "dev") -> str:
    sizes = f"SELECT unnest(range(0, (SELECT max(cache_size) FROM (SELECT cache_size FROM {a} UNION ALL SELECT cache_size FROM {b})) + {step}, {step})) AS cache_size"
    return f"""{on_grid(a, sizes, out + '_a')}, {on_grid(b, sizes, out + '_b')},
    {out} AS (SELECT workload, avg(abs(x.miss_ratio - y.miss_ratio)) AS mean_deviation, max(abs(x.miss_ratio - y.miss_ratio)) AS worst_deviation
      FROM {out}_a x JOIN {out}_b y USING (workload, cache_size) JOIN (SELECT workload, max(cache_size) AS e FROM (SELECT workload, cache_size FROM {a} UNION ALL SELECT workload, cache_size FROM {b}) GROUP BY 1) USING (workload)
      WHERE cache_size <= ceil(e / {float(step)}) * {step} GROUP BY 1)"""
