"""Queries of the methods, baselines and measures, each with SQL that recomputes it where SQL can."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spark_perturb.functions import params
from spark_perturb.functions.digest import uniform, uniform_sql
from spark_perturb.functions.udf import BlockTable, entropy_udaf, keep_udf, strata_plans
from spark_perturb.operators import audit, bucketize, estimate, measure, publish
from spark_perturb.operators.publish import SplitPublisher
from spark_perturb.plans import search
from spark_perturb.sources.specs import SPECS, load, planted
from spark_perturb.workloads import experiments as ex
from spark_perturb.workloads import fixtures as fx
from spark_perturb.workloads import plan_sql
from spark_perturb.workloads.oracle import KEY, amp_sql, estimate_sql, frac, group_estimates, halves_ctes, pick_sql, values_sql, whole_ctes

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None, key: str | None = None):
    def add(f):
        QUERIES[key or f.__name__] = f
        if sql is not None:
            ORACLE_SQL[key or f.__name__] = sql
        return f

    return add


def r6(c):
    return F.round(c, 6)


# ---- shared pieces --------------------------------------------------------------------------------------------------

PRIOR, POST = 13, 6
EVENT_COLS = SPECS["value50"].public_names


def events50(spark: SparkSession, d: str) -> DataFrame:
    return ex.secret_rows(spark, d, "value50")


def whole_release(spark: SparkSession, d: str, spec: str = "value50", prior: float = 1 / PRIOR, post: float = 1 / POST, mode: str = "attained"):
    rows = ex.secret_rows(spark, d, spec)
    p = SplitPublisher(prior, post, key=KEY)
    p.fit_whole(rows, mode)
    return rows, *p.publish(rows)


def halves(rows: DataFrame) -> DataFrame:
    """A split by a fixed rule: low codes, high codes, and a drawn half of those between."""
    coin = F.when(uniform(KEY, "half", F.col("row_key")) < 0.5, 0).otherwise(1)
    return rows.withColumn("sub_id", F.when(F.col("code") < 20, 0).when(F.col("code") >= 30, 1).otherwise(coin))


def halves_release(spark: SparkSession, d: str, spec: str = "value50", post: int = 3):
    """(assigned rows, published rows, plan rows) of the rule's split."""
    rows = ex.secret_rows(spark, d, spec)
    assigned = halves(rows)
    plan_rows = publish.recounted_plan(assigned, publish.protected_table(rows, 1 / PRIOR), 1 / post)
    return assigned, publish.randomize_split(assigned, plan_rows, KEY), plan_rows


WHOLE = whole_ctes("value50", PRIOR, POST)
HALVES = halves_ctes("value50", PRIOR, 3)


# ---- randomizers ----------------------------------------------------------------------------------------------------


@query(f"WITH {WHOLE} SELECT row_key, event_type, y FROM pub")
def whole_randomize(spark, d):
    return whole_release(spark, d)[1].select("row_key", "event_type", "y")


@query(f"WITH {whole_ctes('price50', PRIOR, POST)} SELECT l_returnflag, l_linestatus, y, count(*) AS cnt FROM pub GROUP BY ALL")
def whole_randomize_lineitem(spark, d):
    return whole_release(spark, d, "price50")[1].groupBy("l_returnflag", "l_linestatus", "y").agg(F.count("*").alias("cnt"))


@query(
    f"WITH base AS ({SPECS['value50'].sql()}), dom AS (SELECT list(DISTINCT code ORDER BY code) AS domain FROM base) "
    f"SELECT row_key, code AS kept, domain[(least(floor({uniform_sql(KEY, 'value', 'row_key')} * len(domain))::BIGINT, len(domain) - 1) + 1)::BIGINT] AS noise FROM base, dom"
)
def keep_limits(spark, d):
    """Keep probability 1 leaves every value, 0 is noise alone."""
    rows = events50(spark, d)
    domain = sorted(publish.collect_histogram(rows))
    kept = publish.randomize_whole(rows, domain, 1.0, KEY).select("row_key", F.col("y").alias("kept"))
    return kept.join(publish.randomize_whole(rows, domain, 0.0, KEY).select("row_key", F.col("y").alias("noise")), "row_key")


@query(
    f"WITH {WHOLE}, one AS (SELECT row_key, CASE WHEN {uniform_sql(KEY, 'coin', 'row_key')} < keep THEN code ELSE "
    f"domain[(least(floor(({uniform_sql(KEY, 'coin', 'row_key')} - keep) / (1 - keep) * len(domain))::BIGINT, len(domain) - 1) + 1)::BIGINT] END AS y FROM base, par) SELECT row_key, y FROM one"
)
def single_draw_randomize(spark, d):
    rows = events50(spark, d)
    p = SplitPublisher(1 / PRIOR, 1 / POST)
    s = p.fit_whole(rows).subs[0]
    return publish.randomize_whole(rows, s.domain, s.keep, KEY, draws=1).select("row_key", "y")


@query()
def fast_hash_randomize(spark, d):
    rows = events50(spark, d)
    p = SplitPublisher(1 / PRIOR, 1 / POST, key=KEY, rng="xxhash")
    p.fit_whole(rows)
    return p.publish(rows)[0].select("row_key", "y")


@query(f"WITH {HALVES} SELECT row_key, sub_id, y FROM pub")
def split_randomize(spark, d):
    return halves_release(spark, d)[1].select("row_key", "sub_id", "y")


# ---- parameters -----------------------------------------------------------------------------------------------------


def domain_sizes(df: DataFrame, names: dict[str, str]) -> DataFrame:
    """(attribute, m): distinct values of the expressions, in one pass."""
    s = df.agg(*(F.expr(f"count(distinct {e})").alias(n) for n, e in names.items()))
    return s.unpivot([], s.columns, "attribute", "m")


def domain_sizes_sql(table: str, names: dict[str, str]) -> str:
    return "(" + " UNION ALL ".join(f"SELECT '{n}' AS attribute, count(DISTINCT {e}) AS m FROM {table}" for n, e in names.items()) + ")"


_LINE_DOMAINS = {"price": SPECS["price50"].code, "quantity": "l_quantity", "discount": "l_discount", "tax": "l_tax", "line": "l_linenumber", "flag": "l_returnflag", "status": "l_linestatus"}
_KEEP_SQL = "SELECT attribute, m, round((5.0::DOUBLE - 1) / (m - 1 + 5.0::DOUBLE), 6) AS keep, round(1 / (m - 1 + 5.0::DOUBLE), 6) AS swap FROM "


def _keep_of(sizes: DataFrame) -> DataFrame:
    amp = F.lit(5.0)
    return sizes.select("attribute", "m", r6(params.solve_keep(F.col("m"), amp)).alias("keep"), r6(params.solve_swap(F.col("m"), amp)).alias("swap"))


@query(_KEEP_SQL + domain_sizes_sql("lineitem", _LINE_DOMAINS))
def keep_by_domain(spark, d):
    return _keep_of(domain_sizes(load(spark, d, "lineitem"), _LINE_DOMAINS))


#: (l_linenumber, n, m, top, prior): rows, values and the largest share of a value in each group of the table.
_LINE_GROUPS = f"WITH h AS (SELECT l_linenumber, code, count(*) AS freq FROM ({SPECS['price50'].sql()}) GROUP BY 1, 2), g AS (SELECT l_linenumber, sum(freq)::BIGINT AS n, count(*) AS m, max(freq)::BIGINT AS top, max(freq)::DOUBLE / sum(freq)::DOUBLE AS prior FROM h GROUP BY 1)"


def _line_groups(spark: SparkSession, d: str) -> DataFrame:
    h = ex.secret_rows(spark, d, "price50").groupBy("l_linenumber", "code").agg(F.count("*").alias("freq"))
    return h.groupBy("l_linenumber").agg(F.sum("freq").alias("n"), F.count("*").alias("m"), F.max("freq").alias("top")).withColumn("prior", F.col("top") / F.col("n"))


def _each(name: str, values: tuple) -> Column:
    return F.explode(F.array(*map(F.lit, values))).alias(name)


@query(_LINE_GROUPS + f" SELECT l_linenumber, b, round({amp_sql('prior', '(1.0::DOUBLE / b)')}, 6) AS amp FROM g, {values_sql([(b,) for b in fx.POST_LEVELS], 'b')}")
def amp_grid(spark, d):
    """Ratios for the attained cap of each group of the table and each posterior cap 1 / b."""
    g = _line_groups(spark, d).select("l_linenumber", "prior", _each("b", fx.POST_LEVELS))
    return g.select("l_linenumber", "b", r6(params.max_amp(F.col("prior"), F.lit(1.0) / F.col("b"))).alias("amp"))


@query(_LINE_GROUPS + " SELECT l_linenumber, code, theta, round(2 * exp(-freq::DOUBLE * theta * theta / 4), 9) AS bound FROM h, " + values_sql([(f"{t}::DOUBLE",) for t in (0.05, 0.1, 0.2)], "theta"))
def tail_bound_grid(spark, d):
    """Bounds for every value's count in each group of the table."""
    h = ex.secret_rows(spark, d, "price50").groupBy("l_linenumber", "code").agg(F.count("*").cast("double").alias("mu"))
    g = h.select("l_linenumber", "code", "mu", _each("theta", (0.05, 0.1, 0.2)))
    return g.select("l_linenumber", "code", "theta", F.round(params.tail_bound(F.col("mu"), F.col("theta")), 9).alias("bound"))


@query(
    _LINE_GROUPS + f", k AS (SELECT l_linenumber, n, (amp - 1) / (m - 1 + amp) AS keep FROM (SELECT *, {amp_sql('prior', frac(POST))} AS amp FROM g)) SELECT l_linenumber, n, eps, delta, round(4 * ln(2 / delta) / (eps * eps * keep * keep), 3) AS rows FROM k, "
    + values_sql([(f"{e}::DOUBLE", f"{t}::DOUBLE") for e in (0.01, 0.05) for t in (0.05, 0.01)], "eps, delta")
)
def min_rows_grid(spark, d):
    """Rows that each group of the table would need, beside those that it has."""
    g = _line_groups(spark, d).withColumn("amp", params.max_amp(F.col("prior"), F.lit(1.0) / POST))
    g = g.select("l_linenumber", "n", params.solve_keep(F.col("m"), F.col("amp")).alias("keep"), _each("eps", (0.01, 0.05))).select("*", _each("delta", (0.05, 0.01)))
    return g.select("l_linenumber", "n", "eps", "delta", F.round(params.min_rows(F.col("eps"), F.col("delta"), F.col("keep")), 3).alias("rows"))


_A = params.confidence_factor(0.05)


@query(_LINE_GROUPS + f" SELECT l_linenumber, n, m, amp, round({_A!r}::DOUBLE / sqrt(n) * (m / (amp - 1) + 1), 6) AS eps FROM g, " + values_sql([("2.5::DOUBLE",), ("10.0::DOUBLE",)], "amp"))
def error_bound_grid(spark, d):
    """Bounds for each group of the table at two ratios."""
    g = _line_groups(spark, d).select("l_linenumber", "n", "m", _each("amp", (2.5, 10.0)))
    return g.select("l_linenumber", "n", "m", "amp", r6(params.error_bound(F.col("n"), F.col("m"), F.col("amp"))).alias("eps"))


@query(f"WITH {HALVES}, d AS (SELECT sub_id, m, amp, unnest(domain) AS x, domain FROM par) SELECT sub_id, x, y, round(CASE WHEN x = y THEN amp ELSE 1 END / (m - 1 + amp), 9) AS prob FROM (SELECT *, unnest(domain) AS y FROM d)")
def transition_matrix(spark, d):
    return audit.transition_long(halves_release(spark, d)[2]).withColumn("prob", F.round("prob", 9))


@query(f"WITH {HALVES} SELECT sub_id, unnest(domain) AS y, round(amp, 6) AS ratio FROM par")
def amplification_check(spark, d):
    return audit.check_amplification(audit.transition_long(halves_release(spark, d)[2])).withColumn("ratio", r6(F.col("ratio")))


@query("SELECT p_brand, p_size, (row_number() OVER (ORDER BY p_brand, p_size) - 1)::INT AS code FROM (SELECT DISTINCT p_brand, p_size FROM part)")
def compound_domain(spark, d):
    return publish.compound_domain(load(spark, d, "part"), ["p_brand", "p_size"])


@query("SELECT p_brand, p_size, (row_number() OVER (ORDER BY p_brand, p_size) - 1)::INT AS code FROM (SELECT DISTINCT p_brand FROM part) a, (SELECT DISTINCT p_size FROM part) b")
def compound_cross_domain(spark, d):
    return publish.compound_domain(load(spark, d, "part"), ["p_brand", "p_size"], "cross")


# ---- estimates ------------------------------------------------------------------------------------------------------


@query(f"WITH {WHOLE} SELECT code, round(est, 6) AS est FROM {group_estimates([])}")
def reconstruct_whole(spark, d):
    _, pub, plan = whole_release(spark, d)
    return estimate.reconstruct(pub, plan).select("code", r6(F.col("est")).alias("est"))


@query(f"WITH {WHOLE} SELECT code, round(est, 6) AS est FROM {group_estimates([])}")
def reconstruct_inverse(spark, d):
    _, pub, plan = whole_release(spark, d)
    return estimate.reconstruct(pub, plan, method="inverse").select("code", r6(F.col("est")).alias("est"))


@query(
    f"WITH {WHOLE}, e AS (SELECT code, greatest(0.0::DOUBLE, least((SELECT n FROM tot)::DOUBLE, est)) AS est FROM {group_estimates([])}) SELECT code, round(est * (SELECT n FROM tot) / (SELECT sum(est) FROM e), 4) AS est FROM e"
)
def reconstruct_clipped(spark, d):
    _, pub, plan = whole_release(spark, d)
    return estimate.reconstruct(pub, plan, post="clip").select("code", F.round("est", 4).alias("est"))


@query(
    f"WITH {HALVES}, parts AS (SELECT sub_id, count(*) AS size, count(*) FILTER (y = 25) AS cnt FROM pub WHERE event_type = 'click' AND user7 = 3 GROUP BY 1) "
    f"SELECT sum(size)::BIGINT AS size, round(sum(CASE WHEN list_contains(domain, 25) THEN {estimate_sql('cnt', 'size')} ELSE 0 END), 6) AS est FROM parts JOIN par USING (sub_id)"
)
def count_query_single(spark, d):
    _, pub, plan = halves_release(spark, d)
    return estimate.estimate_count(pub, plan, (F.col("event_type") == "click") & (F.col("user7") == 3), 25).select("size", r6(F.col("est")).alias("est"))


@query(f"WITH {HALVES} SELECT event_type, user7, code, round(est, 5) AS est FROM {group_estimates(['event_type', 'user7'])}")
def estimate_group_by(spark, d):
    _, pub, plan = halves_release(spark, d)
    return estimate.estimate_group_by(pub, plan, ["event_type", "user7"]).withColumn("est", F.round("est", 5))


_CUBE = " UNION ALL ".join(
    f"SELECT {g} AS gid, {'event_type' if 'event_type' in c else 'NULL::VARCHAR'} AS event_type, {'user7' if 'user7' in c else 'NULL::INT'} AS user7, code, round(est, 5) AS est FROM {group_estimates(c)}"
    for g, c in ((3, []), (1, ["event_type"]), (2, ["user7"]), (0, ["event_type", "user7"]))
)


@query(f"WITH {HALVES} {_CUBE}")
def estimate_cube(spark, d):
    _, pub, plan = halves_release(spark, d)
    return estimate.estimate_cube(pub.drop("hour_band"), plan, ["event_type", "user7"]).withColumn("est", F.round("est", 5))


@query(f"WITH {HALVES} SELECT code, round(est, 5) AS est FROM {group_estimates([])}")
def estimate_split_total(spark, d):
    _, pub, plan = halves_release(spark, d)
    return estimate.reconstruct(pub, plan).withColumn("est", F.round("est", 5))


@query(
    f"WITH {HALVES}, w AS (SELECT event_type, CASE WHEN list_contains(domain, 22) THEN CASE WHEN y = 22 THEN (m - 1 + amp) / (amp - 1) ELSE 0 END - 1 / (amp - 1) ELSE 0 END AS w FROM pub JOIN par USING (sub_id)) "
    "SELECT event_type, round(sum(w), 4) AS est FROM w GROUP BY 1"
)
def estimation_weights(spark, d):
    _, pub, plan = halves_release(spark, d)
    return estimate.with_estimation_weights(pub, plan, 22).groupBy("event_type").agg(F.round(F.sum("weight"), 4).alias("est"))


# ---- plan quantities ------------------------------------------------------------------------------------------------


@query(f"WITH {HALVES} SELECT code FROM prot")
def protected_set(spark, d):
    return publish.protected_table(events50(spark, d), 1 / PRIOR)


@query(f"WITH {HALVES} SELECT sub_id, round(attained, 9) AS attained FROM par")
def attained_caps(spark, d):
    return halves_release(spark, d)[2].select("sub_id", F.round("attained", 9).alias("attained"))


@query(f"WITH {HALVES} SELECT sub_id, n, m, round(amp, 6) AS amp, round(keep, 6) AS keep, round(swap, 6) AS swap, array_to_string(domain, ',') AS domain FROM par")
def sub_table_params(spark, d):
    p = halves_release(spark, d)[2]
    return p.select("sub_id", "n", "m", r6(F.col("amp")).alias("amp"), r6(F.col("keep")).alias("keep"), r6(F.col("swap")).alias("swap"), F.array_join(F.col("domain").cast("array<string>"), ",").alias("domain"))


@query(f"WITH {HALVES} SELECT sub_id, round(attained, 9) AS attained, attained < {frac(3)} AS acts_as FROM par")
def acts_as_check(spark, d):
    return publish.acts_as(halves_release(spark, d)[2], 1 / 3).withColumn("attained", F.round("attained", 9))


@query(f"WITH {HALVES} SELECT round(sum(n * ({_A!r}::DOUBLE / sqrt(n) * (m / (amp - 1) + 1))) / sum(n), 6) AS bound FROM par")
def split_error_bound(spark, d):
    return measure.split_error_bound(halves_release(spark, d)[2]).withColumn("bound", r6(F.col("bound")))


_HIST = f"WITH base AS ({SPECS['value50'].sql()}), hist AS (SELECT code, count(*) AS freq FROM base GROUP BY 1), prot AS (SELECT code FROM hist WHERE freq::DOUBLE / (SELECT sum(freq) FROM hist) <= {frac(PRIOR)} + 1e-12)"


@query(_HIST + " SELECT (sum(freq) // max(freq) FILTER (code IN (SELECT code FROM prot)))::BIGINT AS theta FROM hist")
def spread_level(spark, d):
    h = publish.histogram(events50(spark, d))
    p = publish.protected_table(events50(spark, d), 1 / PRIOR).withColumnRenamed("code", "p")
    j = h.join(F.broadcast(p), F.col("code") == F.col("p"), "left")
    return j.agg(F.expr("sum(freq) div max(case when p is not null then freq end)").alias("theta"))


@query(_HIST + ", t AS (SELECT unnest(range(5, 26)) AS theta) SELECT theta, max(freq) FILTER (code IN (SELECT code FROM prot)) * theta <= sum(freq) AS balanced FROM hist, t GROUP BY theta")
def balance_check(spark, d):
    h = publish.collect_histogram(events50(spark, d))
    p = search.protected_values(h, 1 / PRIOR)
    return spark.createDataFrame([(t, search.is_balanced(h, t, p)) for t in range(5, 26)], "theta long, balanced boolean")


_CARVE = f"""
WITH RECURSIVE base AS ({SPECS["price50"].sql()}), hist AS (SELECT code, count(*) AS freq FROM base GROUP BY 1),
s AS (SELECT list_sort(list({{'k': -freq, 'c': code}})) AS rest, (sum(freq) // max(freq))::BIGINT AS theta FROM hist),
r AS (
  SELECT 0 AS block, rest, theta, list_filter(rest, lambda x: false) AS taken FROM s
  UNION ALL
  SELECT block + 1,
    CASE WHEN h > 0 THEN list_sort(list_filter(list_concat(list_transform(rest[1:theta], lambda x: {{'k': x.k + h, 'c': x.c}}), rest[theta + 1:]), lambda x: x.k < 0)) ELSE list_filter(rest, lambda x: false) END,
    theta,
    CASE WHEN h > 0 THEN list_transform(rest[1:theta], lambda x: {{'k': h, 'c': x.c}}) ELSE list_transform(rest, lambda x: {{'k': -x.k, 'c': x.c}}) END
  FROM (SELECT *, CASE WHEN len(rest) >= theta THEN least(-rest[theta].k, (-list_sum(list_transform(rest, lambda x: x.k)))::BIGINT // theta - coalesce(-rest[theta + 1].k, 0)) ELSE 0 END AS h
        FROM r WHERE len(rest) > 0)),
b AS (SELECT (block - 1)::INT AS block, unnest(taken) AS e FROM r WHERE block > 0)
"""
_BLOCKS = " SELECT block, e.c AS code, e.k::BIGINT AS cnt FROM b"


@query(_CARVE + _BLOCKS)
def carve_blocks(spark, d):
    h = publish.collect_histogram(ex.secret_rows(spark, d, "price50"))
    return fx.blocks_table(spark, search.carve_blocks(h, search.spread_level(h, set(h))))


_CARVE_PARTIAL = "WITH RECURSIVE " + plan_sql.carve_ctes(SPECS["value50"].sql(), 20)


@query(_CARVE_PARTIAL + _BLOCKS)
def carve_blocks_partial(spark, d):
    """Blocks where values over a prior cap of 1/20 need no protection and fill blocks up."""
    h = publish.collect_histogram(events50(spark, d))
    p = search.protected_values(h, 1 / 20)
    return fx.blocks_table(spark, search.carve_blocks(h, search.spread_level(h, p), p))


@query(_CARVE + " SELECT x.block AS i, y.block AS j, sum(x.e.k * y.e.k)::BIGINT AS common FROM b x JOIN b y ON x.e.c = y.e.c GROUP BY 1, 2")
def overlap_matrix(spark, d):
    b = carve_blocks(spark, d)
    return b.alias("a").join(b.alias("b"), "code").groupBy(F.col("a.block").alias("i"), F.col("b.block").alias("j")).agg(F.sum(F.col("a.cnt") * F.col("b.cnt")).alias("common"))


_PRICE = SPECS["price50"].sql()
_PLAN = "WITH RECURSIVE " + plan_sql.plan_ctes(_PRICE, PRIOR, (POST,))
_ORDERED = "WITH RECURSIVE " + plan_sql.order_ctes(_PRICE, PRIOR)


def _fit(spark, d, spec="price50", prior=1 / PRIOR, post=1 / POST, **kw):
    rows = ex.secret_rows(spark, d, spec)
    p = SplitPublisher(prior, post, key=KEY, **kw)
    p.fit(rows)
    return rows, p


@query(_ORDERED + " SELECT place, block FROM placed")
def order_blocks(spark, d):
    _, p = _fit(spark, d)
    return spark.createDataFrame(list(enumerate(p.plan.order)), "place int, block int")


def _band_sql(variant: str, order: str) -> str:
    return f"""SELECT '{variant}' AS variant, (SELECT max(abs(p.place - q.place)) FROM near JOIN {order} p ON near.i = p.block JOIN {order} q ON near.j = q.block)::INT AS bandwidth,
    (SELECT sum(place - first) FROM (SELECT q.place, min(p.place) AS first FROM near JOIN {order} p ON near.i = p.block JOIN {order} q ON near.j = q.block GROUP BY 1))::INT AS envelope,
    (SELECT count(*) FROM {order} p JOIN {order} q ON q.place = p.place + 1 JOIN b x ON x.block = p.block JOIN b y ON y.block = q.block AND x.e.c = y.e.c)::INT AS shared"""


_BAND = _ORDERED + ", near AS (SELECT DISTINCT x.block AS i, y.block AS j FROM b x JOIN b y ON x.e.c = y.e.c) " + " UNION ALL ".join(
    _band_sql(v, o) for v, o in (("banded", "placed"), ("carved", "(SELECT DISTINCT block AS place, block FROM bl)"))
)


@query(_BAND)
def band_stats(spark, d):
    _, p = _fit(spark, d)
    orders = {"banded": p.plan.order, "carved": list(range(len(p.plan.blocks)))}
    return spark.createDataFrame([(k, *search.band_stats(o, p.plan.blocks).values()) for k, o in orders.items()], "variant string, bandwidth int, envelope int, shared int")


_SEQ = [0, 2, 1, 3, 4]
_TEN_BLOCKS = search.carve_blocks(fx.TEN_VALUES, 3)
_PLACED = [(_SEQ.index(b), c, f) for b, block in enumerate([{1: 6, 2: 6, 3: 6}, {1: 4, 4: 4, 5: 4}, {1: 2, 2: 2, 6: 2}, {4: 1, 6: 1, 7: 1}, {8: 1, 9: 1, 10: 1}]) for c, f in block.items()]
_SEGMENTS = f"""
t AS {values_sql(_PLACED, "place, code, cnt")},
ends AS (SELECT a.i, b.i AS j FROM (SELECT DISTINCT place AS i FROM t) a, (SELECT DISTINCT place AS i FROM t) b WHERE a.i <= b.i),
sums AS (SELECT i, j, code, sum(cnt) AS cnt FROM ends JOIN t ON place BETWEEN i AND j GROUP BY 1, 2, 3),
seg AS (SELECT i, j, sum(cnt)::BIGINT AS n, count(*)::INT AS m, max(cnt)::DOUBLE / sum(cnt)::DOUBLE AS att FROM sums GROUP BY 1, 2),
cost AS (SELECT i, j, n, m, CASE WHEN att < 2.0::DOUBLE / 3 THEN n / 42.0::DOUBLE / sqrt(n) * (m / ({amp_sql("att", "(2.0::DOUBLE / 3)")} - 1) + 1) END AS cost FROM seg)"""


_SPANNED = _PLAN + f", att AS (SELECT *, top::DOUBLE / n AS a, (SELECT sum(freq) FROM hist)::DOUBLE AS total FROM spanned), cost AS (SELECT i, j, n, m, CASE WHEN top IS NULL THEN n / total / sqrt(n) WHEN a < {frac(POST)} - 1e-12 THEN n / total / sqrt(n) * (m / ({amp_sql('a', frac(POST))} - 1) + 1) END AS cost FROM att)"


@query(_SPANNED + " SELECT i::INT AS i, j::INT AS j, n, m::INT AS m, round(cost, 6) AS cost FROM cost")
def merge_segment_costs(spark, d):
    """Weighted error of every run of the table's blocks in order, in units of the confidence factor."""
    _, p = _fit(spark, d)
    blocks, order, out, total = p.plan.blocks, p.plan.order, [], sum(s.n for s in p.plan.subs)
    for i in range(len(order)):
        counts: dict[int, int] = {}
        for j in range(i, len(order)):
            for c, f in blocks[order[j]].items():
                counts[c] = counts.get(c, 0) + f
            n = sum(counts.values())
            err = search.run_error(n, len(counts), max((f for c, f in counts.items() if c in p.plan.protected), default=0), 1 / POST, 0.05) / _A
            out.append((i, j, n, len(counts), None if math.isinf(err) else round(n / total * err, 6)))
    return spark.createDataFrame(out, "i int, j int, n long, m int, cost double")


@query(_PLAN + f" SELECT (SELECT string_agg(lo || '-' || (hi - 1), '|' ORDER BY lo) FROM runs) AS runs, round((SELECT sum(cost) FROM par) / {_A!r}::DOUBLE, 6) AS bound")
def merge_plan(spark, d):
    """The best cuts of the table's blocks in order, and their bound in units of the confidence factor."""
    _, p = _fit(spark, d)
    spans, at = [], 0
    for run in p.plan.runs:
        spans.append(f"{at}-{at + len(run) - 1}")
        at += len(run)
    return spark.createDataFrame([("|".join(spans), round(p.plan.bound / _A, 6))], "runs string, bound double")


# ---- allocation and publishing --------------------------------------------------------------------------------------


_RANKED = f"ranked AS (SELECT *, row_number() OVER (PARTITION BY code ORDER BY {uniform_sql(KEY, 'place', 'row_key')}, row_key) - 1 AS rank FROM base)"


@query(
    "WITH RECURSIVE " + plan_sql.plan_ctes(SPECS["value50"].sql(), PRIOR, (POST,)) + f", {_RANKED}, quota AS (SELECT *, coalesce(sum(cnt) OVER (PARTITION BY code ORDER BY block ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS lo FROM quotas) "
    "SELECT row_key, ranked.code, sub_id FROM ranked JOIN quota ON ranked.code = quota.code AND rank >= lo AND rank < lo + cnt"
)
def assign_exact(spark, d):
    """Rows of the events, drawn to the plan's sub-tables."""
    rows, p = _fit(spark, d, "value50")
    return publish.assign_rows(rows, p.plan, KEY, "rank").select("row_key", "code", "sub_id")


@query(_PLAN + " SELECT sub_id, code, cnt FROM cnts")
def assign_bucketed(spark, d):
    """Rows by sub-table and value: the plan's own counts, whatever the buckets."""
    rows, p = _fit(spark, d)
    return publish.assign_rows(rows, p.plan, KEY, "bucketed").groupBy("sub_id", "code").agg(F.count("*").alias("cnt"))


@query(plan_sql.drawn_counts_sql(_PRICE, PRIOR, POST))
def assign_bernoulli(spark, d):
    rows, p = _fit(spark, d)
    return publish.bernoulli_assign(rows, p.plan, KEY).groupBy("sub_id", "code").agg(F.count("*").alias("cnt"))


@query()
def publish_split(spark, d):
    rows, p = _fit(spark, d)
    return p.publish(rows)[0]


_EXACT = f"""{_PLAN},
quota AS (SELECT *, coalesce(sum(cnt) OVER (PARTITION BY code ORDER BY block ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS lo FROM quotas),
ranked AS (SELECT *, row_number() OVER (PARTITION BY code ORDER BY {uniform_sql(KEY, "place", "row_key")}, row_key) - 1 AS rank FROM base),
asg AS (SELECT ranked.* EXCLUDE (rank), sub_id FROM ranked JOIN quota ON ranked.code = quota.code AND rank >= lo AND rank < lo + cnt),
pub AS (SELECT a.* EXCLUDE (code), {pick_sql()} AS y FROM asg a JOIN par USING (sub_id))
"""


@query(_EXACT + " SELECT row_key, l_returnflag, l_linestatus, l_linenumber, sub_id, y FROM pub")
def publish_split_exact(spark, d):
    """The whole release with ranks that any engine finds; the SQL finds the plan, too."""
    rows, p = _fit(spark, d, method="rank")
    return p.publish(rows)[0].select("row_key", "l_returnflag", "l_linestatus", "l_linenumber", "sub_id", "y")


@query(f"WITH {whole_ctes('quantity50', PRIOR, POST)} SELECT row_key, y, sub_id FROM pub")
def publish_degenerate(spark, d):
    """On a flat column the plan is one sub-table, and the release equals the whole-domain one."""
    rows, p = _fit(spark, d, "quantity50")
    return p.publish(rows)[0].select("row_key", "y", "sub_id")


_STRATA = " UNION ALL ".join(
    f"SELECT * FROM (WITH RECURSIVE {plan_sql.plan_ctes(f"SELECT * FROM ({_PRICE}) WHERE l_returnflag = '{v}'", PRIOR, (3,))} SELECT '{v}' AS l_returnflag, sub_id, n, m, round(attained, 9) AS attained, round(amp, 6) AS amp, round(keep, 6) AS keep FROM par)"
    for v in "ANR"
)


@query(_STRATA, key="strata_plans")
def strata_split_plans(spark, d):
    rows = ex.secret_rows(spark, d, "price50")
    hist = rows.groupBy("l_returnflag", "code").agg(F.count("*").alias("freq"))
    return strata_plans(hist, "l_returnflag", 1 / PRIOR, 1 / 3).withColumns({"attained": F.round("attained", 9), "amp": r6(F.col("amp")), "keep": r6(F.col("keep"))})


# ---- baselines ------------------------------------------------------------------------------------------------------


def _params_row(spark, d, spec, prior, post, mode):
    s = search.whole_plan(publish.collect_histogram(ex.secret_rows(spark, d, spec)), prior, post, prior_mode=mode).subs[0]
    return spark.createDataFrame([(s.n, len(s.counts), round(s.attained, 9), round(s.amp, 6), round(s.keep, 6))], "n long, m int, prior double, amp double, keep double")


@query(f"WITH {whole_ctes('price50', PRIOR, POST, stated=True)} SELECT n, m, round(attained, 9) AS prior, round(amp, 6) AS amp, round(keep, 6) AS keep FROM par")
def baseline_whole_stated(spark, d):
    return _params_row(spark, d, "price50", 1 / PRIOR, 1 / POST, "stated")


@query(f"WITH {whole_ctes('price50', PRIOR, POST)} SELECT n, m, round(attained, 9) AS prior, round(amp, 6) AS amp, round(keep, 6) AS keep FROM par")
def baseline_whole_attained(spark, d):
    return _params_row(spark, d, "price50", 1 / PRIOR, 1 / POST, "attained")


_DISEASE = "CASE WHEN event_id % 100 < 40 THEN 0 WHEN event_id % 100 < 70 THEN 1 WHEN event_id % 100 < 99 THEN 2 ELSE 3 END"


def _diseases(spark, d):
    return load(spark, d, "events", "event_id").select(F.col("event_id").cast("string").alias("row_key"), F.expr(_DISEASE).alias("code"))


@query(
    f"WITH b AS (SELECT {_DISEASE} AS code FROM events), s AS (SELECT CASE WHEN code IN (0, 3) THEN 0 ELSE 1 END AS sub_id, code, count(*) AS cnt FROM b GROUP BY 1, 2) "
    "SELECT sub_id, code, round(cnt::DOUBLE / (SELECT count(*) FROM b), 6) AS share, round(cnt::DOUBLE / sum(cnt) OVER (PARTITION BY sub_id)::DOUBLE, 6) AS share_in_part FROM s"
)
def domain_split_risk(spark, d):
    """Splitting the domain lets one value dominate its part."""
    return _shares_in_parts(_diseases(spark, d))


def _shares_in_parts(rows: DataFrame) -> DataFrame:
    g = bucketize.domain_split(rows, {0: 0, 3: 0, 1: 1, 2: 1}).groupBy("sub_id", "code").agg(F.count("*").alias("cnt"))
    every, part = Window.partitionBy(F.lit(1)), Window.partitionBy("sub_id")
    return g.select("sub_id", "code", r6(F.col("cnt") / F.sum("cnt").over(every)).alias("share"), r6(F.col("cnt") / F.sum("cnt").over(part)).alias("share_in_part"))


@query("WITH s AS (SELECT count(DISTINCT l_returnflag) a, count(DISTINCT l_linestatus) b, count(DISTINCT l_linenumber) c, count(DISTINCT l_quantity) e FROM lineitem) SELECT a * b * c * e AS m, round(4.0::DOUBLE / (a * b * c * e + 4), 9) AS keep FROM s")
def baseline_cross_keep(spark, d):
    """Randomizing all columns at once: the domain is the product of all."""
    s = load(spark, d, "lineitem").agg(*(F.countDistinct(c).alias(c) for c in ("l_returnflag", "l_linestatus", "l_linenumber", "l_quantity")))
    m = F.col("l_returnflag") * F.col("l_linestatus") * F.col("l_linenumber") * F.col("l_quantity")
    return s.select(m.alias("m"), F.round(params.solve_keep(m, F.lit(5.0)), 9).alias("keep"))


@query("WITH s AS (SELECT count(DISTINCT (p_brand, p_size)) AS o, count(DISTINCT p_brand) * count(DISTINCT p_size) AS x FROM part) SELECT o AS observed, x AS crossed, round(4.0::DOUBLE / (o + 4), 9) AS keep_observed, round(4.0::DOUBLE / (x + 4), 9) AS keep_crossed FROM s")
def baseline_compound_keep(spark, d):
    s = load(spark, d, "part").agg(F.countDistinct("p_brand", "p_size").alias("o"), (F.countDistinct("p_brand") * F.countDistinct("p_size")).alias("x"))
    k = lambda c: F.round(params.solve_keep(F.col(c), F.lit(5.0)), 9)
    return s.select(F.col("o").alias("observed"), F.col("x").alias("crossed"), k("o").alias("keep_observed"), k("x").alias("keep_crossed"))


@query(
    f"WITH RECURSIVE {plan_sql.diverse_ctes(SPECS['value50'].sql(), POST)}, {_RANKED} SELECT row_key, r.code, (q.block::BIGINT * 1099511627776 + CASE WHEN even THEN rank - lo ELSE 0 END)::BIGINT AS bucket FROM ranked r JOIN heights q ON r.code = q.code AND rank >= lo AND rank < lo + cnt",
    key="bucketize",
)
def bucketize_rows(spark, d):
    """Buckets of the events at diversity 6."""
    rows = events50(spark, d)
    public, _ = bucketize.bucketize(rows, POST, KEY, "rank")
    return public.join(rows.select("row_key", "code"), "row_key").select("row_key", "code", "bucket")


_BUCKET_RULE = f"floor({uniform_sql(KEY, 'bucket', 'row_key')} * 200)::BIGINT"


@query(
    f"WITH base AS ({SPECS['value50'].sql()}), b AS (SELECT *, {_BUCKET_RULE} AS bucket FROM base), per AS (SELECT bucket, event_type, count(*) AS rows FROM b GROUP BY 1, 2), c AS (SELECT bucket, code, count(*) AS cnt FROM b GROUP BY 1, 2), "
    "s AS (SELECT *, sum(cnt) OVER (PARTITION BY bucket) AS size FROM c) SELECT event_type, code, round(sum(rows * cnt / size::DOUBLE), 5) AS est FROM per JOIN s USING (bucket) GROUP BY 1, 2"
)
def bucket_estimate(spark, d):
    """Even spreading of bucket counts, over 200 drawn buckets."""
    rows = events50(spark, d).withColumn("bucket", F.floor(uniform(KEY, "bucket", F.col("row_key")) * 200))
    est = bucketize.bucket_estimates(rows.drop("code"), rows.groupBy("bucket", "code").agg(F.count("*").alias("cnt")), ["event_type"])
    return est.withColumn("est", F.round("est", 5))


@query(f"WITH base AS ({SPECS['value14'].sql()}), h AS (SELECT code, count(*) AS f FROM base GROUP BY 1) SELECT l::INT AS diversity, sum(f)::BIGINT AS n, max(f)::BIGINT AS top, max(f) * l <= sum(f) AS eligible FROM h, (SELECT unnest([10, 8, 6, 4, 3]) AS l) GROUP BY l")
def eligibility(spark, d):
    h = publish.histogram(ex.secret_rows(spark, d, "value14")).agg(F.sum("freq").alias("n"), F.max("freq").alias("top"))
    levels = F.explode(F.array(*map(F.lit, (10, 8, 6, 4, 3)))).alias("diversity")
    return h.select(levels, "n", "top").withColumn("eligible", F.col("top") * F.col("diversity") <= F.col("n"))


_ROLLED = f"WITH base AS ({SPECS['value50'].sql()}), c AS (SELECT event_type, user7 // 4 * 4 AS user7, hour_band // 2 * 2 AS hour_band, code, count(*) AS cnt FROM base GROUP BY 1, 2, 3, 4) "
_WIDTHS = {"user7": 4, "hour_band": 2}


@query(_ROLLED + f"SELECT event_type, user7, hour_band, sum(cnt)::BIGINT AS n, max(cnt)::BIGINT AS top, max(cnt) * {POST} <= sum(cnt) AS eligible FROM c GROUP BY 1, 2, 3")
def rolled_up_groups(spark, d):
    """Generalized public columns: the groups they make and whether those are diverse enough."""
    return bucketize.rolled_up_groups(events50(spark, d), EVENT_COLS, _WIDTHS, POST)


@query(
    _ROLLED + "SELECT event_type, (user7 + a)::INT AS user7, (hour_band + b)::INT AS hour_band, code, round(cnt / 8.0::DOUBLE, 6) AS est FROM c, (SELECT unnest([0, 1, 2, 3]) AS a), (SELECT unnest([0, 1]) AS b)"
)
def rolled_up_estimate(spark, d):
    """Counts of the original cells as the generalized table gives them."""
    return bucketize.rolled_up_estimates(events50(spark, d), EVENT_COLS, _WIDTHS).withColumn("est", r6(F.col("est")))


_CAP = f"base AS ({SPECS['value14'].sql()}), h AS (SELECT code, count(*) AS f FROM base GROUP BY 1), t AS (SELECT max(c) AS cap FROM (SELECT unnest(range(0, (SELECT max(f) + 1 FROM h)::BIGINT)) AS c) WHERE (SELECT sum(least(f, c)) FROM h) >= 10 * c)"


@query(f"WITH {_CAP} SELECT cap, (SELECT sum(least(f, cap)) FROM h)::BIGINT AS rows_left, (SELECT sum(f - least(f, cap)) FROM h)::BIGINT AS suppressed FROM t")
def suppress_cap(spark, d):
    h = publish.collect_histogram(ex.secret_rows(spark, d, "value14"))
    c = search.suppression_cap(h, 10)
    left = sum(min(f, c) for f in h.values())
    return spark.createDataFrame([(c, left, sum(h.values()) - left)], "cap long, rows_left long, suppressed long")


@query(
    f"WITH {_CAP}, r AS (SELECT row_key, code, row_number() OVER (PARTITION BY code ORDER BY {uniform_sql(KEY + '|suppress', 'place', 'row_key')}, row_key) - 1 AS rank FROM base) SELECT row_key, code FROM r, t WHERE rank < cap"
)
def suppressed_rows(spark, d):
    return bucketize.suppress(ex.secret_rows(spark, d, "value14"), 10, KEY, "rank").select("row_key", "code")


@query(f"WITH {_CAP} SELECT code, f AS freq, least(f, cap)::BIGINT AS rows_left, round(least(f, cap)::DOUBLE / f - 1, 6) AS bias FROM h, t")
def suppress_bias(spark, d):
    """What suppression does to each value's count: estimates from the rows left are short by so much of it."""
    rows = ex.secret_rows(spark, d, "value14")
    left = publish.histogram(bucketize.suppress(rows, 10, KEY)).select(F.col("code").alias("l_code"), F.col("freq").alias("rows_left"))
    both = publish.histogram(rows).join(left, F.col("code") == F.col("l_code"), "left").withColumn("rows_left", F.coalesce("rows_left", F.lit(0)))
    return both.select("code", "freq", "rows_left", r6(F.col("rows_left") / F.col("freq") - 1).alias("bias"))


@query()
def ablation_bounds(spark, d):
    return ex.ablation_bounds(spark, d, "price50", 1 / PRIOR, POST)


# ---- measures -------------------------------------------------------------------------------------------------------


@query(
    "SELECT a AS attribute, m, round(4.0::DOUBLE / (m + 4), 6) AS keep, round(1.0::DOUBLE / (m + 4), 6) AS swap FROM (SELECT 'ship_month' a, count(DISTINCT year(l_shipdate) * 12 + month(l_shipdate)) m FROM lineitem UNION ALL SELECT 'size', count(DISTINCT p_size) FROM part "
    "UNION ALL SELECT 'quantity', count(DISTINCT l_quantity) FROM lineitem UNION ALL SELECT 'tax', count(DISTINCT l_tax) FROM lineitem UNION ALL SELECT 'line', count(DISTINCT l_linenumber) FROM lineitem "
    "UNION ALL SELECT 'type', count(DISTINCT p_type) FROM part UNION ALL SELECT 'status', count(DISTINCT l_linestatus) FROM lineitem)"
)
def table1_given_columns(spark, d):
    """Domain sizes of given columns, in one pass over each table, with the keep probability at ratio 5."""
    l, p = load(spark, d, "lineitem"), load(spark, d, "part")
    a = l.agg(F.countDistinct(F.year("l_shipdate") * 12 + F.month("l_shipdate")).alias("ship_month"), *(F.countDistinct(c).alias(n) for n, c in (("quantity", "l_quantity"), ("tax", "l_tax"), ("line", "l_linenumber"), ("status", "l_linestatus"))))
    b = p.agg(F.countDistinct("p_size").alias("size"), F.countDistinct("p_type").alias("type"))
    sizes = [x.unpivot([], x.columns, "attribute", "m") for x in (a, b)]
    t = sizes[0].unionByName(sizes[1])
    return t.select("attribute", "m", r6(params.solve_keep(F.col("m"), F.lit(5.0))).alias("keep"), r6(params.solve_swap(F.col("m"), F.lit(5.0))).alias("swap"))


def _stats(spark, d, spec):
    s = ex.stats_by_size(spark, d, spec, 1 / PRIOR, POST)
    return s.withColumns({c: r6(F.col(c)) for c in ("avg_m", "avg_amp", "bound_ratio")})


@query(plan_sql.stats_by_size_sql(_PRICE, PRIOR, POST, ex.SAMPLES))
def table3_stats(spark, d):
    return _stats(spark, d, "price50")


_MATRIX = "d AS (SELECT sub_id, n, m, amp, unnest(domain) AS x, domain FROM par), mat AS (SELECT sub_id, x, y, CASE WHEN x = y THEN amp ELSE 1 END / (m - 1 + amp) AS prob FROM (SELECT *, unnest(domain) AS y FROM d))"


def _with_counts(assigned: DataFrame, plan_rows: DataFrame) -> DataFrame:
    counts = assigned.groupBy("sub_id", "code").agg(F.count("*").alias("cnt")).groupBy("sub_id").agg(F.map_from_entries(F.collect_list(F.struct("code", "cnt"))).alias("counts"))
    return plan_rows.join(counts, "sub_id")


@query(f"WITH {HALVES}, {_MATRIX}, j AS (SELECT mat.sub_id, x, y, cnt * prob AS joint FROM mat JOIN cnts ON mat.sub_id = cnts.sub_id AND x = cnts.code) SELECT sub_id, x, y, round(joint / sum(joint) OVER (PARTITION BY sub_id, y), 7) AS posterior FROM j")
def posterior_audit(spark, d):
    assigned, _, plan = halves_release(spark, d)
    return audit.posterior_audit(_with_counts(assigned, plan)).withColumn("posterior", F.round("posterior", 7))


@query(f"WITH {HALVES} SELECT c.sub_id, code AS x, round(amp * (cnt::DOUBLE / n) / (amp * (cnt::DOUBLE / n) + 1 - cnt::DOUBLE / n), 7) AS posterior FROM cnts c JOIN par USING (sub_id)")
def posterior_closed(spark, d):
    assigned, _, plan = halves_release(spark, d)
    return audit.posterior_closed(_with_counts(assigned, plan)).withColumn("posterior", F.round("posterior", 7))


@query(f"WITH {HALVES} SELECT sub_id, x, y, count(*) AS cnt, round(count(*)::DOUBLE / sum(count(*)) OVER (PARTITION BY sub_id, y)::DOUBLE, 7) AS share FROM pub GROUP BY 1, 2, 3")
def posterior_empirical(spark, d):
    assigned, pub, _ = halves_release(spark, d)
    return audit.posterior_empirical(assigned, pub).withColumn("share", F.round("share", 7))


@query(f"WITH {WHOLE}, e AS (SELECT code, est FROM {group_estimates([])}) SELECT code, freq, round(est, 5) AS est, round(abs(freq - est) / freq, 6) AS rel_err FROM hist JOIN e USING (code)")
def reconstruction_error(spark, d):
    rows, pub, plan = whole_release(spark, d)
    out = measure.reconstruction_error(publish.histogram(rows), estimate.reconstruct(pub, plan))
    return out.select("code", "freq", F.round("est", 5).alias("est"), r6(F.col("rel_err")).alias("rel_err"))


_LEVELS = "WITH RECURSIVE " + plan_sql.plan_ctes(_PRICE, PRIOR, fx.POST_LEVELS)


@query(f"{_LEVELS}, p AS (SELECT level, sum(cost) AS split FROM par GROUP BY 1) SELECT level, round(split / w.cost, 6) AS ratio FROM p JOIN {plan_sql.whole_par(PRIOR)} w USING (level)")
def bound_ratio(spark, d):
    """Bound of the split over that of the whole table, for every level."""
    h = publish.collect_histogram(ex.secret_rows(spark, d, "price50"))
    out = [(k, round(search.plan_split(h, 1 / PRIOR, 1 / k).bound / search.whole_plan(h, 1 / PRIOR, 1 / k).bound, 6)) for k in fx.POST_LEVELS]
    return spark.createDataFrame(out, "level int, ratio double")


_COVER_KEYS = 20


@query(
    f"WITH {WHOLE}, keys AS (SELECT unnest(range(0, {_COVER_KEYS})) AS inst), many AS (SELECT inst, inst || '#' || row_key AS row_key, code, keep, domain FROM base, par, keys), "
    f"c AS (SELECT inst, y, count(*) AS cnt FROM (SELECT inst, {pick_sql()} AS y FROM many) GROUP BY 1, 2), "
    f"e AS (SELECT abs({estimate_sql('coalesce(cnt, 0)', 'n')} - freq) / n < {_A!r}::DOUBLE / sqrt(n) * (m / (amp - 1) + 1) AS inside FROM hist h CROSS JOIN keys CROSS JOIN par LEFT JOIN c ON c.inst = keys.inst AND c.y = h.code) "
    "SELECT round(avg(inside::INT), 9) AS covered, count(*) AS estimates FROM e"
)
def bound_coverage(spark, d):
    """Share of keyed instances whose every estimate is within the whole table's bound."""
    rows = events50(spark, d).select("row_key", "code")
    s = search.whole_plan(publish.collect_histogram(rows), 1 / PRIOR, 1 / POST).subs[0]
    n, m, dom = s.n, len(s.counts), F.array(*map(F.lit, s.domain))
    many = rows.withColumn("inst", F.explode(F.sequence(F.lit(0), F.lit(_COVER_KEYS - 1))))
    y = publish.randomized(F.col("code"), F.lit(s.keep), dom, KEY, F.concat_ws("#", F.col("inst").cast("string"), F.col("row_key")))
    counts = many.select("inst", y.alias("y")).groupBy("inst", "y").count()
    truth = spark.createDataFrame(sorted(s.counts.items()), "y int, freq long")
    grid = truth.crossJoin(spark.range(_COVER_KEYS).select(F.col("id").cast("int").alias("inst")))  # values never published, too
    counts = grid.join(counts, ["inst", "y"], "left").withColumn("count", F.coalesce("count", F.lit(0)))
    err = F.abs(params.estimate(F.col("count"), F.lit(n), F.lit(m), F.lit(s.amp)) - F.col("freq")) / n
    eps = params.error_bound(n, m, s.amp)
    return counts.agg(F.round(F.avg((err < eps).cast("double")), 9).alias("covered"), F.count("*").alias("estimates"))


_POOL_COLS = ["event_type", "user7"]
_POOL = " UNION ALL ".join(
    f"SELECT {g} AS gid, {'event_type' if 'event_type' in c else 'NULL::VARCHAR'} AS event_type, {'user7' if 'user7' in c else 'NULL::INT'} AS user7, code, count(*) AS act FROM base GROUP BY ALL"
    for g, c in ((3, []), (1, ["event_type"]), (2, ["user7"]), (0, _POOL_COLS))
)


@query(f"WITH base AS ({SPECS['value50'].sql()}) SELECT * FROM ({_POOL})")
def w13_pool(spark, d):
    return measure.query_pool(events50(spark, d).drop("hour_band"), _POOL_COLS)


_PAIRS = f"pool AS ({_POOL}), ests AS ({_CUBE.replace('round(est, 5)', 'est')}), pairs AS (SELECT p.*, coalesce(e.est, 0) AS est FROM pool p LEFT JOIN ests e ON p.gid = e.gid AND p.code = e.code AND p.event_type IS NOT DISTINCT FROM e.event_type AND p.user7 IS NOT DISTINCT FROM e.user7)"


def _halves_pairs(spark, d):
    assigned, pub, plan = halves_release(spark, d)
    pool = measure.query_pool(assigned.drop("hour_band", "sub_id"), _POOL_COLS)
    return measure.paired(pool, estimate.estimate_cube(pub.drop("hour_band"), plan, _POOL_COLS), _POOL_COLS), assigned


@query(f"WITH {HALVES}, {_PAIRS} SELECT s::DOUBLE AS selectivity, count(*) AS queries, round(avg(abs(act - est) / act), 6) AS rel_err FROM pairs, (SELECT unnest([0.001::DOUBLE, 0.005::DOUBLE, 0.01::DOUBLE]) AS s) WHERE act >= s * (SELECT count(*) FROM base) GROUP BY s")
def relative_error_by_selectivity(spark, d):
    pairs, rows = _halves_pairs(spark, d)
    return measure.relative_error(pairs, rows.count()).withColumn("rel_err", r6(F.col("rel_err")))


@query(
    f"WITH {HALVES}, {_PAIRS}, p AS (SELECT *, abs(act - est) / act AS err FROM pairs WHERE act >= 0.001::DOUBLE * (SELECT count(*) FROM base)) "
    "SELECT count(*) AS queries, round(sqrt(avg((act - est) ** 2)), 4) AS rmse, round(corr(act, est), 6) AS corr, round(avg(CASE WHEN err <= 0.1 THEN 1.0::DOUBLE ELSE 0 END), 6) AS within10, round(avg(CASE WHEN err <= 0.5 THEN 1.0::DOUBLE ELSE 0 END), 6) AS within50 FROM p"
)
def act_vs_est(spark, d):
    pairs, rows = _halves_pairs(spark, d)
    s = measure.scatter(pairs, rows.count())
    return s.select("queries", F.round("rmse", 4).alias("rmse"), *(r6(F.col(c)).alias(c) for c in ("corr", "within10", "within50")))


@query(f"WITH {HALVES}, p AS (SELECT c.sub_id, m, cnt::DOUBLE / n AS p FROM cnts c JOIN par USING (sub_id)) SELECT sub_id, m, round(-sum(p * log2(p)), 6) AS bits FROM p GROUP BY 1, 2")
def subdomain_disclosure(spark, d):
    assigned, _, plan = halves_release(spark, d)
    return audit.subdomain_disclosure(_with_counts(assigned, plan)).withColumn("bits", r6(F.col("bits")))


@query(
    f"WITH {HALVES}, e AS (SELECT code, est FROM {group_estimates([])}), v AS (SELECT code, sum(cnt) AS freq, sum((cnt * (keep + swap) * (1 - (keep + swap)) + (n - cnt) * swap * (1 - swap)) / (keep * keep)) AS var FROM cnts JOIN par USING (sub_id) GROUP BY 1) "
    "SELECT code, round((est - freq) / sqrt(var), 4) AS z FROM v JOIN e USING (code)"
)
def estimate_zscore(spark, d):
    assigned, pub, plan = halves_release(spark, d)
    by_sub = assigned.groupBy("sub_id", "code").agg(F.count("*").alias("freq"))
    return measure.z_scores(pub, plan, by_sub, estimate.reconstruct(pub, plan)).withColumn("z", F.round("z", 4))


# ---- workloads ------------------------------------------------------------------------------------------------------


_EVENT_DOMAINS = {"value50": SPECS["value50"].code, "value3w": SPECS["value3w"].code, "value14": SPECS["value14"].code} | {n: e for n, e in SPECS["value50"].public}


@query(_KEEP_SQL + domain_sizes_sql("events", _EVENT_DOMAINS))
def w01_keep_table(spark, d):
    return _keep_of(domain_sizes(load(spark, d, "events"), _EVENT_DOMAINS))


@query("SELECT 'codes' AS domain, 15000 AS m, round(1.0::DOUBLE / 15004, 9) AS swap, round(5.0::DOUBLE / 15004, 9) AS stay UNION ALL SELECT 'partkey', m, round(1.0::DOUBLE / (m + 4), 9), round(5.0::DOUBLE / (m + 4), 9) FROM (SELECT count(DISTINCT l_partkey) AS m FROM lineitem) UNION ALL SELECT 'custkey', m, round(1.0::DOUBLE / (m + 4), 9), round(5.0::DOUBLE / (m + 4), 9) FROM (SELECT count(DISTINCT o_custkey) AS m FROM orders)")
def w02_large_domain(spark, d):
    a = spark.createDataFrame([("codes", fx.LARGE_DOMAIN)], "domain string, m long")
    b = load(spark, d, "lineitem").agg(F.lit("partkey").alias("domain"), F.countDistinct("l_partkey").alias("m"))
    c = load(spark, d, "orders").agg(F.lit("custkey").alias("domain"), F.countDistinct("o_custkey").alias("m"))
    m = F.col("m")
    return a.unionByName(b).unionByName(c).select("domain", "m", F.round(params.solve_swap(m, F.lit(5.0)), 9).alias("swap"), F.round(F.lit(5.0) / (m + 4), 9).alias("stay"))


@query("SELECT 'literal' AS pair, 5390 AS m, round(4.0::DOUBLE / 5394, 9) AS keep UNION ALL SELECT 'brand_size', m, round(4.0::DOUBLE / (m + 4), 9) FROM (SELECT count(DISTINCT p_brand) * count(DISTINCT p_size) AS m FROM part) UNION ALL SELECT 'quantity_discount', m, round(4.0::DOUBLE / (m + 4), 9) FROM (SELECT count(DISTINCT l_quantity) * count(DISTINCT l_discount) AS m FROM lineitem)")
def w03_compound(spark, d):
    a = spark.createDataFrame([("literal", math.prod(fx.COMPOUND))], "pair string, m long")
    b = load(spark, d, "part").agg(F.lit("brand_size").alias("pair"), (F.countDistinct("p_brand") * F.countDistinct("p_size")).alias("m"))
    c = load(spark, d, "lineitem").agg(F.lit("quantity_discount").alias("pair"), (F.countDistinct("l_quantity") * F.countDistinct("l_discount")).alias("m"))
    return a.unionByName(b).unionByName(c).select("pair", "m", F.round(params.solve_keep(F.col("m"), F.lit(5.0)), 9).alias("keep"))


_FOUR = [(k, 0 if k in (0, 3) else 1, f) for k, f in enumerate(fx.FOUR_SHARES)]


@query(f"WITH s AS {values_sql(_FOUR, 'code, sub_id, cnt')} SELECT sub_id, code, round(cnt::DOUBLE / (SELECT sum(cnt) FROM s), 6) AS share, round(cnt::DOUBLE / (sum(cnt) OVER (PARTITION BY sub_id))::DOUBLE, 6) AS share_in_part FROM s")
def w04_skew_attack(spark, d):
    """The four shares of the example, split by value; ``domain_split_risk`` has the same on recoded events."""
    rows = spark.createDataFrame([(f"{k}-{i}", k) for k, f in enumerate(fx.FOUR_SHARES) for i in range(f)], "row_key string, code int")
    return _shares_in_parts(rows)


_PRINTED = [(k, c, f) for k, part in enumerate(fx.PRINTED_SPLIT) for c, f in part.items()]


@query(
    f"WITH c AS {values_sql(_PRINTED, 'sub_id, code, cnt')}, s AS (SELECT sub_id, sum(cnt)::BIGINT AS n, count(*)::INT AS m, max(cnt)::DOUBLE / sum(cnt)::DOUBLE AS att FROM c GROUP BY 1), "
    f"a AS (SELECT *, {amp_sql('att', '(2.0::DOUBLE / 3)')} AS amp FROM s) SELECT sub_id, n, m, round(amp, 6) AS amp, round(amp / (m - 1 + amp), 6) AS stay, round(1 / (m - 1 + amp), 6) AS swap FROM a"
)
def w05_params(spark, d):
    """Parameters of the printed split of the worked example."""
    rows = fx.printed_split(spark).withColumn("k", F.explode(F.sequence(F.lit(1), F.col("cnt").cast("int")))).select("sub_id", "code")
    p = publish.recounted_plan(rows, fx.ten_rows(spark).select("code").distinct(), fx.TEN_CAPS[1])
    return p.select("sub_id", "n", "m", r6(F.col("amp")).alias("amp"), r6(F.col("keep") + F.col("swap")).alias("stay"), r6(F.col("swap")).alias("swap"))


@query(_CARVE.replace(f"base AS ({SPECS['price50'].sql()}), hist AS (SELECT code, count(*) AS freq FROM base GROUP BY 1)", f"hist AS {values_sql(list(fx.TEN_VALUES.items()), 'code, freq')}") + _BLOCKS)
def w06_blocks(spark, d):
    """Blocks of the worked example."""
    return fx.blocks_table(spark, search.carve_blocks(fx.TEN_VALUES, search.spread_level(fx.TEN_VALUES, set(fx.TEN_VALUES))))


@query("SELECT * FROM " + values_sql([(1, 1), (2, 3), (3, 2), (4, 4), (5, 5)], "place, block"))
def w07_order(spark, d):
    """Order of the worked example's blocks, numbered from 1."""
    return spark.createDataFrame([(k + 1, b + 1) for k, b in enumerate(search.order_blocks(_TEN_BLOCKS))], "place int, block int")


@query(
    f"WITH RECURSIVE {_SEGMENTS}, cuts AS (SELECT 0 AS nxt, '' AS runs, 0.0::DOUBLE AS total UNION ALL SELECT c.j + 1, runs || CASE WHEN runs = '' THEN '' ELSE '|' END || c.i || '-' || c.j, total + cost FROM cuts JOIN cost c ON c.i = nxt WHERE cost IS NOT NULL) "
    "SELECT runs, round(total, 6) AS bound FROM cuts WHERE nxt = 5 ORDER BY total LIMIT 1"
)
def w08_cuts(spark, d):
    """The best cuts of the worked example; the SQL tries all of them."""
    order = search.order_blocks(_TEN_BLOCKS)
    runs, bound, _ = search.merge_blocks(_TEN_BLOCKS, order, set(fx.TEN_VALUES), 2 / 3)
    spans, at = [], 0
    for run in runs:
        spans.append(f"{at}-{at + len(run) - 1}")
        at += len(run)
    return spark.createDataFrame([("|".join(spans), round(bound / _A, 6))], "runs string, bound double")


@query()
def w09_error_by_L(spark, d):
    return ex.error_by_level(spark, d, "value50", ex.BALANCED)


@query()
def w09_error_by_L_price(spark, d):
    return ex.error_by_level(spark, d, "price50", ex.BALANCED)


@query()
def w09_error_by_L_planted(spark, d):
    return ex.error_by_level(spark, d, "price50", ex.BALANCED, plant=0.75)


def _exact(df: DataFrame) -> DataFrame:
    return df.withColumn("rel_err", r6(F.col("rel_err")))


_EVENTS = SPECS["value50"].sql()
_PLANTED = f"SELECT *, (CASE WHEN {uniform_sql('plant', 'own', 'row_key')} < 0.75 THEN floor(code / 10) ELSE floor({uniform_sql('plant', 'any', 'row_key')} * 5) END)::INT AS planted FROM ({_EVENTS})"


@query(plan_sql.error_sql(_EVENTS, EVENT_COLS, PRIOR, ex.BALANCED["levels"], ex.SELECTIVITIES))
def w09_error_exact(spark, d):
    """Error against the target, with ranks that any engine finds: the SQL makes all three releases itself."""
    return _exact(ex.error_by_level(spark, d, "value50", ex.BALANCED, allocation="rank"))


@query(plan_sql.error_sql(_PLANTED, [*EVENT_COLS, "planted"], PRIOR, ex.BALANCED["levels"], ex.SELECTIVITIES))
def w09_error_exact_planted(spark, d):
    return _exact(ex.error_by_level(spark, d, "value50", ex.BALANCED, plant=0.75, allocation="rank"))


@query(
    " UNION ALL ".join(
        f"SELECT (SELECT count(*) FROM ({plan_sql.sampled(_EVENTS, share)})) AS rows, * EXCLUDE (level) FROM ({plan_sql.error_sql(plan_sql.sampled(_EVENTS, share), EVENT_COLS, PRIOR, (POST,), ex.SELECTIVITIES)})" for share in ex.SAMPLES
    )
)
def w10_error_exact(spark, d):
    """Error against the size, as ``w09_error_exact``."""
    return _exact(ex.error_by_size(spark, d, "value50", ex.BALANCED, POST, allocation="rank"))


@query()
def w10_error_by_n(spark, d):
    return ex.error_by_size(spark, d, "value50", ex.BALANCED, 6)


@query()
def w10_error_by_n_price(spark, d):
    return ex.error_by_size(spark, d, "price50", ex.BALANCED, 6)


_KEPT = "count(*) AS sub_tables, round(avg(m), 6) AS avg_m, round(avg(amp), 6) AS avg_amp, round(avg(keep), 9) AS avg_keep, round(sum(n * keep) / sum(n), 9) AS weighted_keep"


@query(
    f"WITH RECURSIVE {plan_sql.plan_ctes(_PRICE, PRIOR, ex.BALANCED['levels'])} SELECT level, 'split' AS method, {_KEPT} FROM par GROUP BY level UNION ALL SELECT level, 'whole' AS method, {_KEPT} FROM {plan_sql.whole_par(PRIOR)} GROUP BY level"
)
def w11_keep_by_L(spark, d):
    k = ex.keep_by_level(spark, d, "price50", ex.BALANCED)
    return k.withColumns({c: F.round(c, p) for c, p in (("avg_m", 6), ("avg_amp", 6), ("avg_keep", 9), ("weighted_keep", 9))})


@query(
    f"WITH {whole_ctes('price50', PRIOR, POST)}, l AS (SELECT unnest({list(ex.BALANCED['levels'])}) AS level), a AS (SELECT level, m, n, {amp_sql('attained', '(1.0::DOUBLE / level)')} AS amp FROM par, l) "
    "SELECT level::INT AS level, n, m, round(amp, 6) AS amp, round((amp - 1) / (m - 1 + amp), 9) AS keep FROM a"
)
def w11_keep_whole(spark, d):
    """The whole-domain rows of ``w11_keep_by_L``, which need no search."""
    hist = publish.collect_histogram(ex.secret_rows(spark, d, "price50"))
    subs = [(level, search.whole_plan(hist, 1 / PRIOR, 1 / level).subs[0]) for level in ex.BALANCED["levels"]]
    table = [(level, sum(s.counts.values()), len(s.counts), s.amp, s.keep) for level, s in subs]
    return spark.createDataFrame(table, "level int, n long, m int, amp double, keep double").withColumns({"amp": r6(F.col("amp")), "keep": F.round("keep", 9)})


@query(plan_sql.stats_by_size_sql(SPECS["value50"].sql(), PRIOR, POST, ex.SAMPLES))
def w12_plan_stats(spark, d):
    return _stats(spark, d, "value50")


@query()
def w14_act_est(spark, d):
    """The scatter's summary by method."""
    rows = events50(spark, d)
    hist = publish.collect_histogram(rows)
    n, out = sum(hist.values()), None
    for m, p in ex.scored(rows, EVENT_COLS, 1 / PRIOR, 6, hist=hist).items():
        s = measure.scatter(p, n).withColumn("method", F.lit(m))
        out = s if out is None else out.unionByName(s)
    return out


@query()
def w14_points(spark, d):
    """The scatter's points: (act, est) of every query by each method."""
    return ex.scatter_points(spark, d, "value50", 1 / PRIOR, 6).withColumn("est", F.round("est", 4))


@query()
def w16_runtime(spark, d):
    """Seconds of a release by each method as the table grows; they differ from run to run."""
    rows = ex.timed_by_size(spark, d, "price50", 1 / PRIOR, POST, shares=(0.2, 0.6, 1.0))
    return spark.createDataFrame(rows, "rows long, method string, seconds double")


_COUNTED = ("price50", "value50", "value14", "quantity50")


@query(
    " UNION ALL ".join(
        f"SELECT * FROM (WITH RECURSIVE {plan_sql.plan_ctes(SPECS[spec].sql(), PRIOR, (POST,))} SELECT '{spec}' AS spec, (SELECT t FROM graph) AS blocks, (SELECT count(*) FROM bl)::INT AS entries, "
        "(SELECT sum(k - start) FROM (SELECT k, unnest(least_to[1:k]) AS cost, unnest(range(0, k)) AS start FROM ended) WHERE isfinite(cost))::INT AS cells)"
        for spec in _COUNTED
    )
)
def plan_counters(spark, d):
    """What the plan search did: blocks, their entries, cells of the dynamic programme."""
    out = []
    for spec in _COUNTED:
        stats = search.plan_split(publish.collect_histogram(ex.secret_rows(spark, d, spec)), 1 / PRIOR, 1 / POST).stats
        out.append((spec, stats["blocks"], stats["entries"], stats["cells"]))
    return spark.createDataFrame(out, "spec string, blocks int, entries int, cells int")


_SKEWED = whole_ctes("value14", 30, 10)


@query(f"WITH {_SKEWED}, e AS (SELECT event_type, code, est FROM {group_estimates(['event_type'])}), a AS (SELECT event_type, code, count(*) AS act FROM base GROUP BY 1, 2) SELECT event_type, code, act, round(est, 4) AS est FROM a JOIN e USING (event_type, code)")
def w15_skewed(spark, d):
    """On the skewed column the split is one sub-table; its estimates are the whole-domain ones."""
    rows, p = _fit(spark, d, "value14", 1 / 30, 1 / 10)
    pub, plan = p.publish(rows)
    e = estimate.estimate_group_by(pub, plan, ["event_type"])
    act = rows.groupBy("event_type", "code").agg(F.count("*").alias("act"))
    return act.join(e, ["event_type", "code"]).withColumn("est", F.round("est", 4))


@query()
def w15_skewed_errors(spark, d):
    return ex.error_by_level(spark, d, "value14", ex.SKEWED)


@query()
def w15_error_by_n(spark, d):
    return ex.error_by_size(spark, d, "value14", ex.SKEWED, 10)


_STAR = SPECS["price50"]


@query(
    f"WITH {whole_ctes('quantity50', PRIOR, POST, base='SELECT ' + _STAR.row_key + ' AS row_key, o_orderpriority, c_mktsegment, cast(l_quantity as int) AS code FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey')} SELECT o_orderpriority, c_mktsegment, code, round(est, 4) AS est FROM {group_estimates(['o_orderpriority', 'c_mktsegment'])}"
)
def w17_groupby(spark, d):
    """All cells of a GROUP BY over columns of three tables."""
    v = ex.star_view(spark, d)
    rows = v.select(F.expr(_STAR.row_key).alias("row_key"), "o_orderpriority", "c_mktsegment", F.col("l_quantity").cast("int").alias("code"))
    p = SplitPublisher(1 / PRIOR, 1 / POST, key=KEY)
    p.fit_whole(rows)
    pub, plan = p.publish(rows)
    return estimate.estimate_group_by(pub, plan, ["o_orderpriority", "c_mktsegment"]).withColumn("est", F.round("est", 4))


# ---- Arrow functions ------------------------------------------------------------------------------------------------


@query(f"SELECT attribute, m, keep FROM ({ORACLE_SQL['w01_keep_table']})")
def udf_keep(spark, d):
    g = domain_sizes(load(spark, d, "events"), _EVENT_DOMAINS).withColumn("amp", F.lit(5.0))
    return g.select("attribute", "m", r6(keep_udf("m", "amp")).alias("keep"))


@query(f"WITH base AS ({SPECS['value50'].sql()}), h AS (SELECT event_type, code, count(*) AS f FROM base GROUP BY 1, 2), p AS (SELECT event_type, f::DOUBLE / sum(f) OVER (PARTITION BY event_type)::DOUBLE AS p FROM h) SELECT event_type, round(-sum(p * log2(p)), 6) AS bits FROM p GROUP BY 1")
def udaf_entropy(spark, d):
    h = events50(spark, d).groupBy("event_type", "code").agg(F.count("*").cast("double").alias("f"))
    return h.groupBy("event_type").agg(r6(entropy_udaf("f")).alias("bits"))


@query(ORACLE_SQL["carve_blocks"])
def udtf_blocks(spark, d):
    """The table's blocks by the table function, from its histogram as two arrays."""
    h = publish.histogram(ex.secret_rows(spark, d, "price50")).agg(F.collect_list(F.struct("code", "freq")).alias("h"), F.expr("sum(freq) div max(freq)").cast("int").alias("theta"))
    blocks = BlockTable(F.col("h.code").outer(), F.col("h.freq").outer(), F.col("theta").outer())
    return h.lateralJoin(blocks).select("block", "code", "cnt")


@query(
    f"WITH base AS ({SPECS['price50'].sql()}) SELECT (CASE WHEN {uniform_sql('plant', 'own', 'row_key')} < 0.75 THEN floor(code / 10) ELSE floor({uniform_sql('plant', 'any', 'row_key')} * 5) END)::INT AS planted, floor(code / 10)::BIGINT AS tens, count(*) AS count FROM base GROUP BY 1, 2"
)
def planted_dependence(spark, d):
    """Contingency of the planted column and the secret's tens at strength 0.75."""
    rows = planted(SPECS["price50"], load(spark, d, "lineitem"), 0.75)
    return rows.groupBy("planted", F.floor(F.col("code") / 10).alias("tens")).count()
