"""Building blocks of the SQL that recomputes queries on another engine."""

from __future__ import annotations

from spark_perturb.functions.digest import uniform_sql
from spark_perturb.sources.specs import SPECS, SecretSpec

KEY = "release-1"


def frac(k: int) -> str:
    return f"(1.0::DOUBLE / {k})"


def amp_sql(prior: str, post: str) -> str:
    return f"(({post} / {prior}) * ((1 - {prior}) / (1 - {post})))"


def estimate_sql(cnt: str, size: str, m: str = "m", amp: str = "amp") -> str:
    return f"((({m} - 1 + {amp}) * {cnt} - {size}) / ({amp} - 1))"


def pick_sql(keep: str = "keep", domain: str = "domain") -> str:
    """The published value of a row of (row_key, code) beside its sub-table's parameters."""
    u, v = uniform_sql(KEY, "coin", "row_key"), uniform_sql(KEY, "value", "row_key")
    return f"CASE WHEN {u} < {keep} THEN code ELSE {domain}[(least(floor({v} * len({domain}))::BIGINT, len({domain}) - 1) + 1)::BIGINT] END"


def whole_ctes(spec: str | SecretSpec, prior: int, post: int, stated: bool = False, base: str | None = None) -> str:
    """base, hist, prot, par(n, m, attained, amp, keep, swap, domain), pub."""
    base = base or (SPECS[spec] if isinstance(spec, str) else spec).sql()
    cap = frac(prior)
    return f"""
base AS ({base}),
hist AS (SELECT code, count(*) AS freq FROM base GROUP BY code),
tot AS (SELECT sum(freq)::BIGINT AS n, count(*)::INT AS m, list(code ORDER BY code) AS domain FROM hist),
prot AS (SELECT code FROM hist, tot WHERE freq <= {cap} * n + 1e-12 * n),
att AS (SELECT {f"max({cap})" if stated else "max(freq)::DOUBLE / max(n)"} AS attained FROM hist, tot WHERE code IN (SELECT code FROM prot)),
par0 AS (SELECT n, m, domain, attained, {amp_sql("attained", frac(post))} AS amp FROM tot, att),
par AS (SELECT 0 AS sub_id, *, (amp - 1) / (m - 1 + amp) AS keep, 1 / (m - 1 + amp) AS swap FROM par0),
pub AS (SELECT base.* EXCLUDE (code), sub_id, {pick_sql()} AS y, code AS x FROM base, par)"""


HALVES = ("code < 20", "code >= 30")


def halves_ctes(spec: str, prior: int, post: int) -> str:
    """base, asg, hist, prot, cnts, subs (as par, one row per sub-table), pub: a split by a fixed rule."""
    return f"""
base AS ({SPECS[spec].sql()}),
asg AS (SELECT *, CASE WHEN {HALVES[0]} THEN 0 WHEN {HALVES[1]} THEN 1 WHEN {uniform_sql(KEY, "half", "row_key")} < 0.5 THEN 0 ELSE 1 END AS sub_id FROM base),
hist AS (SELECT code, count(*) AS freq FROM base GROUP BY code),
prot AS (SELECT code FROM hist WHERE freq::DOUBLE / (SELECT sum(freq) FROM hist) <= {frac(prior)} + 1e-12),
cnts AS (SELECT sub_id, code, count(*) AS cnt FROM asg GROUP BY 1, 2),
sub0 AS (SELECT sub_id, sum(cnt)::BIGINT AS n, count(*)::INT AS m, list(code ORDER BY code) AS domain,
         max(CASE WHEN code IN (SELECT code FROM prot) THEN cnt END)::DOUBLE / sum(cnt)::DOUBLE AS attained FROM cnts GROUP BY sub_id),
sub1 AS (SELECT *, {amp_sql("attained", frac(post))} AS amp FROM sub0),
par AS (SELECT *, (amp - 1) / (m - 1 + amp) AS keep, 1 / (m - 1 + amp) AS swap FROM sub1),
pub AS (SELECT a.* EXCLUDE (code), {pick_sql()} AS y, code AS x FROM asg a JOIN par USING (sub_id))"""


def group_estimates(cols: list[str], name: str = "est") -> str:
    """Select text: (cols, code, est) from pub and par."""
    keys = "".join(f"{c}, " for c in cols)
    on = "".join(f"g.{c} IS NOT DISTINCT FROM c.{c} AND " for c in cols)
    pick = "".join(f"g.{c}, " for c in cols)
    return f"""
(WITH cells AS (SELECT {keys}sub_id, y, count(*) AS cnt FROM pub GROUP BY ALL),
sizes AS (SELECT {keys}sub_id, sum(cnt)::BIGINT AS size FROM cells GROUP BY ALL),
grid AS (SELECT s.*, p.m, p.amp, unnest(p.domain) AS code FROM sizes s JOIN par p USING (sub_id))
SELECT {pick}g.code, sum({estimate_sql("coalesce(c.cnt, 0)", "g.size")}) AS {name}
FROM grid g LEFT JOIN cells c ON {on}g.sub_id = c.sub_id AND g.code = c.y GROUP BY ALL)"""


def values_sql(rows: list[tuple], names: str) -> str:
    return f"(SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(str, r)) + ')' for r in rows)}) AS t({names}))"
