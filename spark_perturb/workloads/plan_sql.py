"""The whole plan as SQL of another engine: carving, ordering and best cuts from the rows' histogram alone."""

from __future__ import annotations

from spark_perturb.functions.digest import uniform_sql
from spark_perturb.functions.params import confidence_factor
from spark_perturb.workloads.oracle import KEY, amp_sql, estimate_sql, frac, pick_sql

_TOTAL = "(-list_sum(list_transform({0}, lambda x: x.k)))::BIGINT"
_FILL = "least(-x.k, greatest(0, lack - coalesce(-list_sum(list_transform(other[1:i - 1], lambda y: y.k)), 0)))::BIGINT"
_FACTOR = f"{confidence_factor(0.05)!r}::DOUBLE"


def carve_ctes(base: str, prior: int) -> str:
    """base, hist, marked (k, c, keep), b(block, e {k rows, c code}): blocks where values over the prior cap fill up.
    The text that follows WITH RECURSIVE."""
    return f"""
base AS ({base}), hist AS (SELECT code, count(*) AS freq FROM base GROUP BY 1),
marked AS (SELECT -freq AS k, code AS c, freq::DOUBLE / (SELECT sum(freq) FROM hist)::DOUBLE <= {frac(prior)} + 1e-12 AS keep FROM hist),
{_blocks_ctes("(sum(-k) // max(-k) FILTER (keep))::BIGINT")}"""


def _blocks_ctes(theta: str) -> str:
    """s, r and b of :func:`carve_ctes`, from ``marked`` and a level."""
    return f"""s AS (SELECT list_sort(coalesce(list({{'k': k, 'c': c}}) FILTER (keep), [])) AS live, list_sort(coalesce(list({{'k': k, 'c': c}}) FILTER (NOT keep), [])) AS other, {theta} AS theta FROM marked),
r AS (
  SELECT 0 AS block, live, other, theta, list_filter(live, lambda x: false) AS taken FROM s
  UNION ALL
  SELECT block + 1,
    CASE WHEN fits THEN list_sort(list_filter(list_concat(list_transform(live[1:g], lambda x: {{'k': x.k + h, 'c': x.c}}), live[g + 1:]), lambda x: x.k < 0)) ELSE list_filter(live, lambda x: false) END,
    CASE WHEN fits THEN list_sort(list_filter(list_transform(other, lambda x, i: {{'k': x.k + {_FILL}, 'c': x.c}}), lambda x: x.k < 0)) ELSE list_filter(other, lambda x: false) END,
    theta,
    CASE WHEN fits THEN list_filter(list_concat(list_transform(live[1:g], lambda x: {{'k': h, 'c': x.c}}), list_transform(other, lambda x, i: {{'k': {_FILL}, 'c': x.c}})), lambda x: x.k > 0)
      ELSE list_transform(list_concat(live, other), lambda x: {{'k': -x.k, 'c': x.c}}) END
  FROM (SELECT *, len(live) > 0 AND h > 0 AND lack <= spare AS fits
        FROM (SELECT *, (theta - g) * h AS lack, coalesce({_TOTAL.format("other")}, 0) AS spare
              FROM (SELECT *, least(-live[g].k, {_TOTAL.format("list_concat(live, other)")} // theta - coalesce(-live[g + 1].k, 0)) AS h
                    FROM (SELECT *, least(theta, len(live))::BIGINT AS g FROM r WHERE len(live) + len(other) > 0))))),
b AS (SELECT (block - 1)::INT AS block, unnest(taken) AS e FROM r WHERE block > 0)"""


#: placed(place, block): the order of the blocks, from their common values; a walk's state is a list and a place in it.
_ORDER = """
bl AS (SELECT block, e.c AS code, e.k::BIGINT AS cnt FROM b),
nodes AS (SELECT DISTINCT block AS i FROM bl),
links AS (SELECT DISTINCT x.block AS i, y.block AS j FROM bl x JOIN bl y ON x.code = y.code AND x.block <> y.block),
degrees AS (SELECT nodes.i, count(j) AS d FROM nodes LEFT JOIN links ON nodes.i = links.i GROUP BY 1),
lists AS (SELECT d.i, d.d, list(l.j ORDER BY e.d, l.j) FILTER (l.j IS NOT NULL) AS nb FROM degrees d LEFT JOIN links l ON d.i = l.i LEFT JOIN degrees e ON l.j = e.i GROUP BY 1, 2),
graph AS (SELECT list(coalesce(nb, []::INT[]) ORDER BY i) AS nbs, list(i ORDER BY d, -i) AS seeds, count(*)::INT AS t FROM lists),
walk AS (
  SELECT []::INT[] AS seen, 0 AS head, nbs, seeds, t FROM graph
  UNION ALL
  SELECT CASE WHEN head < len(seen) THEN list_concat(seen, list_filter(nbs[seen[head + 1] + 1], lambda x: NOT list_contains(seen, x)))
      ELSE list_append(seen, list_filter(seeds, lambda x: NOT list_contains(seen, x))[1]) END,
    CASE WHEN head < len(seen) THEN head + 1 ELSE head END, nbs, seeds, t
  FROM walk WHERE head < t),
placed AS (SELECT unnest(range(0, t)) AS place, unnest(list_reverse(seen)) AS block FROM walk WHERE head = t)"""


def order_ctes(base: str, prior: int) -> str:
    """:func:`carve_ctes`, bl(block, code, cnt) and placed(place, block)."""
    return f"{carve_ctes(base, prior)},{_ORDER}"


def plan_ctes(base: str, prior: int, levels: tuple[int, ...]) -> str:
    """:func:`order_ctes`, the best cuts for each level (a posterior cap of 1 / level) and cnts(level, sub_id, code, cnt),
    par(level, sub_id, n, m, domain, attained, amp, keep, swap, cost), where amp is null without protected rows."""
    amp = amp_sql("(top::DOUBLE / n)", "(1.0::DOUBLE / level)")
    cost = f"n / (SELECT sum(freq) FROM hist)::DOUBLE * {_FACTOR} / sqrt(n) * CASE WHEN top IS NULL THEN 1 ELSE m / ({amp} - 1) + 1 END"
    return f"""{order_ctes(base, prior)},
levels AS (SELECT unnest({list(levels)}) AS level),
spans AS (SELECT a.place AS i, z.place AS j FROM placed a JOIN placed z ON a.place <= z.place),
sums AS (SELECT i, j, code, sum(cnt)::BIGINT AS cnt FROM spans JOIN placed ON place BETWEEN i AND j JOIN bl USING (block) GROUP BY 1, 2, 3),
spanned AS (SELECT i, j, sum(cnt)::BIGINT AS n, count(*) AS m, max(cnt) FILTER (code IN (SELECT c FROM marked WHERE keep)) AS top FROM sums GROUP BY 1, 2),
costs AS (SELECT level, j, list(CASE WHEN top::DOUBLE / n >= 1.0::DOUBLE / level - 1e-12 THEN 'infinity'::DOUBLE ELSE {cost} END ORDER BY i) AS c FROM spanned, levels GROUP BY 1, 2),
best AS (
  SELECT level, 0 AS k, [0.0::DOUBLE] AS least_to, [0]::BIGINT[] AS cut FROM levels
  UNION ALL
  SELECT level, k + 1, list_append(least_to, list_min(cand)), list_append(cut, list_position(cand, list_min(cand))::BIGINT - 1)
  FROM (SELECT best.*, list_transform(c, lambda x, i: least_to[i] + x) AS cand FROM best JOIN costs ON costs.level = best.level AND costs.j = best.k)),
ended AS (SELECT best.* FROM best, graph WHERE k = t),
back AS (SELECT level, k::BIGINT AS hi, cut[k + 1] AS lo, cut FROM ended UNION ALL SELECT level, lo, cut[lo + 1], cut FROM back WHERE lo > 0),
runs AS (SELECT level, lo, hi, (row_number() OVER (PARTITION BY level ORDER BY lo) - 1)::INT AS sub_id FROM back),
quotas AS (SELECT level, sub_id, block, code, cnt FROM runs JOIN placed ON place >= lo AND place < hi JOIN bl USING (block)),
cnts AS (SELECT level, sub_id, code, sum(cnt)::BIGINT AS cnt FROM quotas GROUP BY 1, 2, 3),
tops AS (SELECT level, sub_id, sum(cnt)::BIGINT AS n, count(*)::INT AS m, list(code ORDER BY code) AS domain, max(cnt) FILTER (code IN (SELECT c FROM marked WHERE keep)) AS top FROM cnts GROUP BY 1, 2),
par AS (SELECT level, sub_id, n, m, domain, coalesce(top::DOUBLE / n, 0) AS attained, {amp} AS amp, coalesce(({amp} - 1) / (m - 1 + {amp}), 1) AS keep, coalesce(1 / (m - 1 + {amp}), 0) AS swap, {cost} AS cost FROM tops)"""


def diverse_ctes(base: str, diversity: int) -> str:
    """base, hist, b and heights(block, code, cnt, lo, even): the blocks of buckets at a diversity, and whether each rank
    of a block is a bucket."""
    return f"""base AS ({base}), hist AS (SELECT code, count(*) AS freq FROM base GROUP BY 1), marked AS (SELECT -freq AS k, code AS c, true AS keep FROM hist), {_blocks_ctes(f"{diversity}::BIGINT")},
heights AS (SELECT *, coalesce(sum(cnt) OVER (PARTITION BY code ORDER BY block ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS lo,
  count(*) OVER w = {diversity} AND min(cnt) OVER w = max(cnt) OVER w AS even FROM (SELECT block, e.c AS code, e.k::BIGINT AS cnt FROM b) WINDOW w AS (PARTITION BY block))"""


def sampled(base: str, share: float) -> str:
    """The rows of a sample, as ``experiments.sample`` takes it."""
    return base if share >= 1 else f"SELECT * FROM ({base}) WHERE {uniform_sql('sample', 'size', 'row_key')} < {share}::DOUBLE"


def whole_par(prior: int) -> str:
    """A table (level, n, m, amp, keep, cost) of the whole domain as one sub-table, beside :func:`plan_ctes`."""
    amp = amp_sql("attained", "(1.0::DOUBLE / level)")
    return (
        f"(SELECT *, (amp - 1) / (m - 1 + amp) AS keep, {_FACTOR} / sqrt(n) * (m / (amp - 1) + 1) AS cost FROM (SELECT level, n, m, {amp} AS amp FROM levels, "
        "(SELECT sum(freq)::BIGINT AS n, count(*) AS m, max(freq) FILTER (code IN (SELECT c FROM marked WHERE keep))::DOUBLE / sum(freq)::DOUBLE AS attained FROM hist)))"
    )


def stats_by_size_sql(base: str, prior: int, level: int, shares: tuple[float, ...]) -> str:
    parts = [
        f"(WITH RECURSIVE {plan_ctes(sampled(base, share), prior, (level,))} SELECT sum(n)::BIGINT AS rows, (SELECT t FROM graph) AS blocks, count(*)::INT AS sub_tables, round(avg(m), 6) AS avg_m, round(avg(amp), 6) AS avg_amp, "
        f"round(sum(cost) / (SELECT cost FROM {whole_par(prior)}), 6) AS bound_ratio FROM par)"
        for share in shares
    ]
    return " UNION ALL ".join(f"SELECT * FROM {p}" for p in parts)


def drawn_counts_sql(base: str, prior: int, level: int) -> str:
    """(sub_id, code, cnt) of rows that each draw a sub-table with the quotas' probabilities."""
    return f"""WITH RECURSIVE {plan_ctes(base, prior, (level,))},
steps AS (SELECT sub_id, code, sum(cnt) OVER w - cnt AS before, sum(cnt) OVER w AS after, sum(cnt) OVER (PARTITION BY code) AS total FROM cnts WINDOW w AS (PARTITION BY code ORDER BY sub_id ROWS UNBOUNDED PRECEDING)),
drawn AS (SELECT code, {uniform_sql(KEY, "draw", "row_key")} AS u FROM base)
SELECT sub_id, drawn.code, count(*) AS cnt FROM drawn JOIN steps ON drawn.code = steps.code AND u >= before::DOUBLE / total AND (u < after::DOUBLE / total OR after = total) GROUP BY 1, 2"""


def error_sql(base: str, cols: list[str], prior: int, levels: tuple[int, ...], selectivities: tuple[float, ...], max_dims: int = 2) -> str:
    """(level, method, selectivity, queries, rel_err) of the split, the whole-domain release and the buckets, all with
    ranks in order of digests: rows are allocated, randomized, dealt to buckets and estimated from."""
    n = len(cols)
    gids = [g for g in range(1 << n) if n - g.bit_count() <= max_dims]
    spread = ", ".join(f"CASE WHEN gid & {1 << (n - 1 - i)} = 0 THEN {c} END AS {c}" for i, c in enumerate(cols))
    keys = "gid, " + ", ".join(cols)
    on = lambda a, b: " AND ".join([f"{a}.gid = {b}.gid", *(f"{a}.{c} IS NOT DISTINCT FROM {b}.{c}" for c in cols)])
    dealt = " UNION ALL ".join(
        f"SELECT {level} AS level, * FROM (WITH RECURSIVE marked AS (SELECT -freq AS k, code AS c, true AS keep FROM hist), {_blocks_ctes(f'{level}::BIGINT')} SELECT block, e.c AS code, e.k::BIGINT AS cnt FROM b)"
        for level in levels
    )
    return f"""WITH RECURSIVE {plan_ctes(base, prior, levels)},
ranked AS (SELECT *, row_number() OVER (PARTITION BY code ORDER BY {uniform_sql(KEY, "place", "row_key")}, row_key) - 1 AS rank FROM base),
quota AS (SELECT *, coalesce(sum(cnt) OVER (PARTITION BY level, code ORDER BY block ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS lo FROM quotas),
both_par AS (SELECT 'split' AS method, level, sub_id, m, amp, keep, domain FROM par UNION ALL SELECT 'whole', level, 0, m, amp, keep, (SELECT list(code ORDER BY code) FROM hist) FROM {whole_par(prior)}),
assigned AS (SELECT 'split' AS method, level, sub_id, ranked.* FROM ranked JOIN quota ON ranked.code = quota.code AND rank >= lo AND rank < lo + cnt UNION ALL SELECT 'whole', level, 0, ranked.* FROM ranked, levels),
pub AS (SELECT a.* EXCLUDE (code), {pick_sql()} AS y FROM assigned a JOIN both_par USING (method, level, sub_id)),
gids AS (SELECT unnest({gids}) AS gid),
cells AS (SELECT method, level, gid, {spread}, sub_id, y, count(*) AS cnt FROM pub, gids GROUP BY ALL),
sizes AS (SELECT method, level, {keys}, sub_id, sum(cnt)::BIGINT AS size FROM cells GROUP BY ALL),
grid AS (SELECT s.*, m, amp, unnest(domain) AS code FROM sizes s JOIN both_par USING (method, level, sub_id)),
inverted AS (SELECT g.method, g.level, {", ".join(f"g.{c}" for c in ["gid", *cols])}, g.code, sum(CASE WHEN amp IS NULL THEN coalesce(cnt, 0) ELSE {estimate_sql("coalesce(cnt, 0)", "size")} END) AS est
  FROM grid g LEFT JOIN cells c ON g.method = c.method AND g.level = c.level AND g.sub_id = c.sub_id AND g.code = c.y AND {on("g", "c")} GROUP BY ALL),
dealt AS ({dealt}),
heights AS (SELECT *, coalesce(sum(cnt) OVER (PARTITION BY level, code ORDER BY block ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS lo,
  count(*) OVER w = level AND min(cnt) OVER w = max(cnt) OVER w AS even FROM dealt WINDOW w AS (PARTITION BY level, block)),
bucketed AS (SELECT level, block, CASE WHEN even THEN rank - lo ELSE 0 END AS part, ranked.* FROM ranked JOIN heights h ON ranked.code = h.code AND rank >= lo AND rank < lo + cnt),
shares AS (SELECT level, block, part, code, count(*) AS cnt, sum(count(*)) OVER (PARTITION BY level, block, part) AS size FROM bucketed GROUP BY 1, 2, 3, 4),
per AS (SELECT level, block, part, gid, {spread}, count(*) AS held FROM bucketed, gids GROUP BY ALL),
evened AS (SELECT level, {keys}, code, sum(held * cnt / size::DOUBLE) AS est FROM per JOIN shares USING (level, block, part) GROUP BY ALL),
found AS (SELECT method, level, {keys}, code, est FROM inverted UNION ALL SELECT 'buckets', level, {keys}, code, est FROM evened),
pool AS (SELECT gid, {spread}, code, count(*) AS act FROM base, gids GROUP BY ALL),
tried AS (SELECT method, level, pool.* FROM pool, levels, (SELECT unnest(['split', 'whole', 'buckets']) AS method)),
pairs AS (SELECT t.*, coalesce(f.est, 0) AS est FROM tried t LEFT JOIN found f ON t.method = f.method AND t.level = f.level AND t.code = f.code AND {on("t", "f")})
SELECT level, method, s AS selectivity, count(*) AS queries, round(avg(abs(act - est) / act), 6) AS rel_err
FROM pairs, (SELECT unnest([{", ".join(f"{x}::DOUBLE" for x in selectivities)}]) AS s) WHERE act >= s * (SELECT count(*) FROM base) GROUP BY 1, 2, 3"""
