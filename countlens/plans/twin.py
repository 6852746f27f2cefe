"""DuckDB forms of the plans, generated from the same hash families and parameters."""

from __future__ import annotations

from countlens.hashing import HashFamily
from countlens.operators import empirical_bayes as eb

WORD = r"\p{L}+"


def words(where: str = "TRUE", table: str = "documents", text: str = "text") -> str:
    return f"SELECT unnest(regexp_extract_all(lower({text}), '{WORD}')) AS token FROM {table} WHERE {where}"


def limbs(source: str, family: HashFamily, tok: str = "token", keep: str = "token") -> str:
    """SELECT keep, b0, b1, ... of the tokens of a relation."""
    hi, lo = family.limbs_sql(tok)
    cols = ", ".join(f"{family.bucket_sql(n, 'hi', 'lo')} AS b{n}" for n in range(family.rows))
    return f"SELECT {keep}, {cols} FROM (SELECT *, {hi} AS hi, {lo} AS lo FROM {source} WHERE {tok} IS NOT NULL)"


def cells(stream: str, family: HashFamily, name: str = "cells", extra: str = "") -> str:
    """CTEs that end in name(extra, row, bucket, cnt) for a SELECT of token (and extra)."""
    keys = f"{extra}, " if extra else ""
    union = " UNION ALL ".join(f"SELECT {keys}w, CAST({n} AS INTEGER) AS row, b{n} AS bucket FROM {name}_h" for n in range(family.rows))
    return f"""{name}_t AS (SELECT {keys}token, count(*) AS w FROM ({stream}) GROUP BY ALL),
{name}_h AS ({limbs(name + '_t', family, keep=keys + 'w')}),
{name} AS (SELECT {keys}row, bucket, CAST(sum(w) AS BIGINT) AS cnt FROM ({union}) GROUP BY ALL)"""


def observed(queries: str, family: HashFamily, cells_name: str = "cells", name: str = "obs", keep: str = "*", on: str = "") -> str:
    """CTEs that end in name(keep, counts): counters of the tokens of the CTE queries."""
    joins = " ".join(f"LEFT JOIN {cells_name} x{n} ON x{n}.row = {n} AND x{n}.bucket = h.b{n}{on.format(x=f'x{n}')}" for n in range(family.rows))
    counts = ", ".join(f"coalesce(x{n}.cnt, 0)" for n in range(family.rows))
    return f"""{name}_h AS ({limbs(queries, family, keep=keep)}),
{name} AS (SELECT h.*, [{counts}] AS counts FROM {name}_h h {joins})"""


def posterior(obs: str, a: float | str, name: str = "pm", m: str | None = None, alpha: float | None = None) -> str:
    """CTEs that end in name(counts, k, p, cdf) over the distinct sorted counters of obs.  a is a number or
    a scalar subquery."""
    once = f" - (len(counts) - 1) * ((lgamma({m} - k + {alpha!r}) - lgamma({m} - k + 1)) - (lgamma({m} + {alpha!r}) - lgamma({m} + 1)))" if m else ""
    return f"""{name}_v AS (SELECT DISTINCT list_sort(counts) AS counts FROM {obs}),
{name}_k AS (SELECT counts, {a if isinstance(a, str) else repr(a)} AS a, unnest(range(0, list_min(counts) + 1)) AS k FROM {name}_v),
{name}_l AS (SELECT counts, k, list_sum(list_transform(counts, lambda c: lgamma(c - k + a) - lgamma(c - k + 1))){once} AS l FROM {name}_k),
{name}_w AS (SELECT counts, k, exp(l - max(l) OVER (PARTITION BY counts)) AS w FROM {name}_l),
{name}_p AS (SELECT counts, k, w / sum(w) OVER (PARTITION BY counts) AS p FROM {name}_w),
{name} AS (SELECT counts, k, p, sum(p) OVER (PARTITION BY counts ORDER BY k) AS cdf FROM {name}_p)"""


def fitted(family: HashFamily, cells_name: str = "cells", name: str = "fitted") -> str:
    """CTEs that end in name(alpha), the root of the likelihood's slope by bisection on its logarithm; for
    WITH RECURSIVE.  Differences of digammas are sums of 1 / (a + i), so that only the number of cells above
    each i is needed."""
    n, j = family.rows, family.buckets
    mid = "exp((lo + hi) / 2)"
    slope = f"list_sum(list_transform(above, lambda s, i: s / ({mid} / {j} + i - 1))) / {j} - {n} * list_sum(list_transform(range(0, m), lambda i: 1.0 / ({mid} + i)))"
    return f"""{name}_t AS (SELECT i, count(*) AS s FROM (SELECT unnest(range(0, cnt)) AS i FROM {cells_name}) GROUP BY i),
{name}_l AS (SELECT list(s ORDER BY i) AS above, CAST(sum(s) / {n} AS BIGINT) AS m FROM {name}_t),
{name}_b AS (SELECT 0 AS it, ln({eb.LOW!r}) AS lo, ln({eb.HIGH!r}) AS hi UNION ALL
SELECT it + 1, CASE WHEN slope > 0 THEN (lo + hi) / 2 ELSE lo END, CASE WHEN slope > 0 THEN hi ELSE (lo + hi) / 2 END
FROM (SELECT it, lo, hi, {slope} AS slope FROM {name}_b, {name}_l WHERE it < 60)),
{name} AS (SELECT exp((lo + hi) / 2) AS alpha FROM {name}_b WHERE it = 60)"""


def summary(pm: str = "pm", name: str = "sm", level: float = 0.9) -> str:
    t = (1 - level) / 2
    return f"""{name} AS (SELECT counts, sum(k * p) AS mean, min(k) FILTER (WHERE cdf >= 0.5 - 1e-9) AS median, max_by(k, p) AS map,
min(k) FILTER (WHERE cdf >= {t!r} - 1e-9) AS lo, coalesce(min(k) FILTER (WHERE cdf >= {(1 - t)!r} - 1e-9), max(k)) AS hi,
max(k) AS top FROM {pm} GROUP BY counts)"""


BAND = "CASE WHEN eta = 0 THEN 'unseen' WHEN eta = 1 THEN '1' WHEN eta < 10 THEN '2-9' WHEN eta < 100 THEN '10-99' WHEN eta < 1000 THEN '100-999' ELSE '1000+' END"
