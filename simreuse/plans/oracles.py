"""SQL twins of the integer path, for DuckDB, put together from the same shapes as the plans."""

from __future__ import annotations

from simreuse.config import ConvSpec, ReuseConfig
from simreuse.functions.numbers import bell_sql

EMBEDDINGS = "e AS (SELECT vec_id AS input_id, vec_id // 100 AS batch_id, unnest(range(0, len(embedding))) AS i, unnest(embedding) AS x FROM embeddings), inputs AS (SELECT input_id, batch_id, i, floor(x::DOUBLE * 65536)::BIGINT AS v FROM e)"


def text(table: str = "documents", key: str = "doc_id", column: str = "text") -> str:
    return f"""texts AS (SELECT {key}::BIGINT AS key, CASE WHEN length({column}) > 0 THEN regexp_extract_all({column}, '(?s).{{1,64}}') ELSE [''] END AS x FROM {table}),
pieces AS (SELECT key, unnest(x) AS piece, unnest(range(0, len(x))) AS n FROM texts),
c AS (SELECT (key << 24) + n AS input_id, key // 100 AS batch_id, p, CASE WHEN p < length(piece) THEN unicode(substr(piece, p + 1, 1)) % 128 END AS code FROM pieces, range(0, 64) r(p)),
inputs AS (SELECT input_id, batch_id, ch * 64 + p AS i, coalesce((code * (2 * ch + 3)) % 17 - 8, 0)::BIGINT AS v FROM c, range(0, 8) s(ch))"""


EVENTS = """top AS (SELECT (max(event_id) + 1 + 19) // 20 AS size FROM events),
e AS (SELECT event_id, user_id, (round(value * 100) - 5000)::BIGINT AS v, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS r FROM events),
inputs AS (SELECT a.event_id AS input_id, a.event_id // size AS batch_id, b.r - a.r AS i, b.v FROM e a JOIN e b ON a.user_id = b.user_id AND b.r BETWEEN a.r AND a.r + 7, top
  WHERE a.r + 7 <= (SELECT max(r) FROM e m WHERE m.user_id = a.user_id))"""

LINEITEM = """l AS (SELECT row_number() OVER () AS input_id, l_orderkey // 1000 AS batch_id, [round(l_quantity * 100)::BIGINT - 2550, round(l_extendedprice)::BIGINT - 38000, round(l_discount * 100000)::BIGINT - 5000, round(l_tax * 100000)::BIGINT - 4000] AS v FROM lineitem),
inputs AS (SELECT input_id, batch_id, unnest(range(0, 4)) AS i, unnest(v) AS v FROM l)"""


def rows(inputs: str) -> str:
    return f"WITH {inputs}, cells AS (SELECT input_id, batch_id, 0::BIGINT AS row_id, i AS k, v FROM inputs)"


def patches(inputs: str, s: ConvSpec) -> str:
    k = f"(ch * {s.k_h} + j) * {s.k_w} + w" if s.layout == "channel_first" else f"(j * {s.k_w} + w) * {s.in_c} + ch"
    return f"""WITH {inputs}, places AS (SELECT y * {s.out_w} + x AS row_id, {k} AS k, (ch * {s.in_h} + y * {s.stride} + j) * {s.in_w} + x * {s.stride} + w AS i
  FROM range(0, {s.out_h}) a(y), range(0, {s.out_w}) b(x), range(0, {s.in_c}) c(ch), range(0, {s.k_h}) d(j), range(0, {s.k_w}) f(w)),
cells AS (SELECT input_id, batch_id, row_id, k, v FROM inputs JOIN places USING (i))"""


def text_groups(cfg: ReuseConfig, key: str = "doc_id", table: str = "documents", column: str = "text") -> str:
    """CTEs up to ``g``: key, s, n (how often a key's text has a patch of five characters) and ``sigs``: s, block_id, sig."""
    plane = bell_sql(f"'{cfg.seed}:' || h || ':' || i")
    return f"""WITH texts AS (SELECT {key} AS key, CASE WHEN length({column}) > 0 THEN regexp_extract_all({column}, '(?s).{{1,64}}') ELSE [''] END AS x FROM {table}),
pieces AS (SELECT key, unnest(x) AS piece FROM texts),
g AS MATERIALIZED (SELECT key, substr(piece, p + 1, 5) AS s, count(*) AS n FROM pieces, range(0, 60) r(p) GROUP BY ALL),
v AS MATERIALIZED (SELECT s, list_transform(range(0, 40), lambda x: CASE WHEN x % 5 < length(s) THEN ((unicode(substr(s, (x % 5 + 1)::INT, 1)) % 128) * (2 * (x // 5) + 3)) % 17 - 8 ELSE 0 END)::DOUBLE[] AS c FROM (SELECT DISTINCT s FROM g)),
planes AS (SELECT h, list(g ORDER BY i)::DOUBLE[] AS g FROM (SELECT h, i, {plane} AS g FROM range(0, {cfg.n_planes}) a(h), range(0, {cfg.sub_len}) b(i)) GROUP BY h),
sigs AS MATERIALIZED (SELECT s, b AS block_id, sum(CASE WHEN list_dot_product(c[b * {cfg.sub_len} + 1 : (b + 1) * {cfg.sub_len}], g) > 0 THEN 1::BIGINT << h ELSE 0 END)::BIGINT AS sig FROM v, range(0, {40 // cfg.sub_len}) t(b), planes GROUP BY ALL)"""


def signed(cells: str, cfg: ReuseConfig) -> str:
    """CTEs up to ``sigs``: input_id, batch_id, row_id, block_id, sig, scope_key."""
    scope = {"input": "input_id", "batch": "batch_id", "across": "0"}[cfg.scope]
    key = f"'{cfg.seed}:' || h || ':' || i"
    return f"""{cells}, planes AS (SELECT h, i, {bell_sql(key)} AS g FROM range(0, {cfg.n_planes}) a(h), range(0, {cfg.sub_len}) b(i)),
dots AS (SELECT input_id, batch_id, row_id, k // {cfg.sub_len} AS block_id, h, sum(v * g) AS d FROM cells JOIN planes ON k % {cfg.sub_len} = i GROUP BY ALL),
sigs AS (SELECT input_id, batch_id, row_id, block_id, sum(CASE WHEN d > 0 THEN 1::BIGINT << h ELSE 0 END)::BIGINT AS sig, {scope}::BIGINT AS scope_key FROM dots GROUP BY ALL)"""


def grouped(cells: str, cfg: ReuseConfig) -> str:
    """CTEs up to ``reps``: scope_key, block_id, sig, n, k, r."""
    base = signed(cells, cfg)
    if cfg.representative == "first":
        return f"""{base}, sizes AS (SELECT scope_key, block_id, sig, count(*) AS n, min((batch_id, input_id, row_id)) AS at FROM sigs GROUP BY ALL),
reps AS (SELECT z.scope_key, z.block_id, z.sig, z.n, c.k, c.v AS r FROM sizes z JOIN sigs s ON s.scope_key = z.scope_key AND s.block_id = z.block_id AND s.sig = z.sig AND (s.batch_id, s.input_id, s.row_id) = z.at JOIN cells c ON c.input_id = s.input_id AND c.row_id = s.row_id AND c.k // {cfg.sub_len} = s.block_id)"""
    return f"""{base}, sums AS (SELECT scope_key, block_id, sig, k, count(*) AS n, sum(v) AS total FROM sigs s JOIN cells c ON c.input_id = s.input_id AND c.row_id = s.row_id AND c.k // {cfg.sub_len} = s.block_id GROUP BY ALL),
reps AS (SELECT scope_key, block_id, sig, n, k, floor(total::DOUBLE / n)::BIGINT AS r FROM sums)"""


def weights(row_len: int, filters: int, prefix: str = "w") -> str:
    key = f"'{prefix}:' || k || ':' || m"
    return f"w AS (SELECT k, m, {bell_sql(key)} >> 8 AS g FROM range(0, {row_len}) a(k), range(0, {filters}) b(m))"


def deltas(filters: int) -> str:
    key = "'d:' || input_id || ':' || row_id || ':' || m"
    return f"deltas AS (SELECT input_id, batch_id, row_id, m, {bell_sql(key)} >> 8 AS d FROM (SELECT DISTINCT input_id, batch_id, row_id FROM cells), range(0, {filters}) b(m))"
