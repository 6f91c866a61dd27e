"""SQL builders for the oracles: schemes, samples and answers over any base query with columns keys, v, rid."""

from __future__ import annotations

import math
from collections.abc import Sequence

from ..functions.hoeffding import log_term
from ..operators.partition import CHUNK


def log_literal(delta: float = 0.95) -> str:
    return f"{log_term(delta)!r}e0"


def need_sql(width: str, population: str, eps: str, delta: float = 0.95) -> str:
    """Sample size of the infinite-population form, capped and floored."""
    return f"(CASE WHEN {width} = 0 THEN 1 WHEN {eps} <= 0 THEN {population} ELSE greatest(1, least({population}, ceil(({width}) * ({width}) * {log_literal(delta)} / (2e0 * {eps} * {eps})))) END)::BIGINT"


def profile_sql(base: str, keys: Sequence[str], rel: float = 0.05) -> str:
    k = ", ".join(keys)
    return f"""base AS MATERIALIZED ({base}),
prof AS MATERIALIZED (SELECT {k}, count(v)::BIGINT AS n, min(v)::DOUBLE AS lo, max(v)::DOUBLE AS hi, sum(v)::DOUBLE / count(v) AS mean,
  {rel!r}e0 * abs(sum(v)::DOUBLE / count(v)) AS eps FROM base GROUP BY {k})"""


def _cell_sql(x: str, delta: float, widths: float) -> str:
    return f"floor(({x} - b.lo) / (b.eps * {widths * math.sqrt(2 / log_term(delta))!r}e0))::BIGINT"


def values_sql(keys: Sequence[str], delta: float = 0.95, chunk: int | None = CHUNK, cells: int | None = None) -> str:
    """CTE vals: distinct values (or cells of them, from x to hi) with multiplicity, target and the chunk of the scan."""
    on = " AND ".join(f"a.{c} = b.{c}" for c in keys)
    ak = ", ".join(f"a.{c}" for c in keys)
    of = _cell_sql("a.v::DOUBLE", delta, 1 / cells) if cells else "a.v"
    part = _cell_sql("min(a.v)::DOUBLE", delta, chunk) if chunk else "0::BIGINT"
    return f"vals AS MATERIALIZED (SELECT {ak}, min(a.v)::DOUBLE AS x, max(a.v)::DOUBLE AS hi, b.eps, {part} AS chunk, count(*) AS c FROM base a JOIN prof b ON {on} WHERE a.v IS NOT NULL GROUP BY {ak}, {of}, b.eps, b.lo)"


def strict_sql(base: str, keys: Sequence[str], rel: float = 0.05, delta: float = 0.95, seed: int = 7, chunk: int | None = CHUNK, cells: int | None = None) -> str:
    """CTEs base, prof, vals, starts, buckets (keys, lo, hi, n, eps, take, bucket_id) and sample of the strict scan."""
    k = ", ".join(keys)
    on = " AND ".join(f"a.{c} = b.{c}" for c in keys)
    ak = ", ".join(f"a.{c}" for c in keys)
    return f"""WITH RECURSIVE {profile_sql(base, keys, rel)},
{values_sql(keys, delta, chunk, cells)},
starts AS (
  SELECT {k}, chunk, min(x) AS s FROM vals GROUP BY {k}, chunk
  UNION ALL
  SELECT {ak}, a.chunk, min(b.x) AS s FROM starts a JOIN vals b ON {on} AND a.chunk = b.chunk WHERE b.x > a.s AND (b.hi - a.s) * (b.hi - a.s) * {log_literal(delta)} > 2e0 * b.eps * b.eps GROUP BY {ak}, a.chunk),
buckets AS MATERIALIZED (
  SELECT *, row_number() OVER (PARTITION BY {k} ORDER BY lo) AS bucket_id FROM (
    SELECT {ak}, b.s, min(a.x) AS lo, max(a.hi) AS hi, sum(a.c)::BIGINT AS n, any_value(a.eps) AS eps, 1::BIGINT AS take
    FROM vals a ASOF JOIN starts b ON {on} AND a.x >= b.s GROUP BY {ak}, b.s)),
{sample_sql(keys, seed)}"""


def cost_sql(base: str, keys: Sequence[str], rel: float = 0.05, delta: float = 0.95, chunk: int | None = CHUNK) -> str:
    """CTEs base, prof, vals and costs (keys, total, buckets) of the cost rule: a fold over each chunk's sorted values.

    The state has the form of a value: first value, rows and sample of the open bucket, sample and number of closed ones.
    """
    k = ", ".join(keys)
    h = f"(CASE WHEN v.lo = s.lo THEN 0 ELSE ceil((v.lo - s.lo) * (v.lo - s.lo) * {log_literal(delta)} / (2e0 * s.eps * s.eps)) END)"
    merged = f"greatest(1, least(s.rows + 1, {h})) <= s.n + 1"
    return f"""WITH {profile_sql(base, keys, rel)},
{values_sql(keys, delta, chunk)},
folded AS MATERIALIZED (
  SELECT {k}, list_reduce(list({{'lo': x, 'rows': c::BIGINT, 'n': 1::BIGINT, 'done': 0::BIGINT, 'closed': 0::BIGINT, 'eps': eps}} ORDER BY x),
    lambda s, v: CASE WHEN {merged}
      THEN {{'lo': s.lo, 'rows': s.rows + v.rows, 'n': greatest(1, least(s.rows + v.rows, {h}))::BIGINT, 'done': s.done, 'closed': s.closed, 'eps': s.eps}}
      ELSE {{'lo': v.lo, 'rows': v.rows, 'n': 1::BIGINT, 'done': s.done + s.n, 'closed': s.closed + 1, 'eps': s.eps}} END) AS f
  FROM vals GROUP BY {k}, chunk),
costs AS (SELECT {k}, sum(f.done + f.n)::BIGINT AS total, sum(f.closed + 1)::BIGINT AS buckets FROM folded GROUP BY {k})"""


def uniform_sql(base: str, keys: Sequence[str], rel: float = 0.05, delta: float = 0.95, seed: int = 7) -> str:
    return f"""WITH {profile_sql(base, keys, rel)},
buckets AS MATERIALIZED (SELECT *, {need_sql('(hi - lo)', 'n', 'eps', delta)} AS take, 1 AS bucket_id FROM prof),
{sample_sql(keys, seed)}"""


def sample_sql(keys: Sequence[str], seed: int = 7) -> str:
    on = " AND ".join(f"a.{c} = b.{c}" for c in keys)
    ak = ", ".join(f"a.{c}" for c in keys)
    k = ", ".join(keys)
    return f"""ranked AS (SELECT a.*, b.bucket_id, b.n AS bucket_rows, b.take, row_number() OVER (PARTITION BY {ak}, b.bucket_id ORDER BY md5('{seed}|' || a.rid), a.rid) AS place
  FROM base a JOIN buckets b ON {on} AND a.v >= b.lo AND a.v <= b.hi),
sample AS MATERIALIZED (SELECT *, bucket_rows::DOUBLE / count(*) OVER (PARTITION BY {k}, bucket_id) AS row_weight FROM ranked WHERE place <= take)"""


def answers_sql(keys: Sequence[str], delta: float = 0.95) -> str:
    """CTE answers after buckets and sample."""
    k = ", ".join(keys)
    on = " AND ".join(f"a.{c} = b.{c}" for c in keys)
    ak = ", ".join(f"a.{c}" for c in keys)
    return f""",
kept AS (SELECT {k}, bucket_id, count(*) AS kept, avg(v::DOUBLE) AS m FROM sample GROUP BY {k}, bucket_id),
own AS (SELECT {ak}, a.n, b.kept, b.m, CASE WHEN b.kept >= a.n THEN 0 ELSE least(a.hi - a.lo, (a.hi - a.lo) * sqrt({log_literal(delta)} / (2 * b.kept))) END AS own
  FROM buckets a JOIN kept b ON {on} AND a.bucket_id = b.bucket_id),
answers AS (SELECT {k}, sum(n)::BIGINT AS rows_total, sum(kept)::BIGINT AS rows_used, sum(n * m) / sum(n) AS avg, sum(n * own) / sum(n) AS avg_err, sqrt(sum((n * own) * (n * own))) / sum(n) AS avg_joint FROM own GROUP BY {k})"""
