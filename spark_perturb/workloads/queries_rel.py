"""Queries of the relational operators, functions and windows that users put around the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spark_perturb.functions.digest import bucket, uniform, uniform_sql
from spark_perturb.operators import audit, estimate, measure, publish
from spark_perturb.sources.specs import SPECS, condition, load, with_null_policy
from spark_perturb.streaming import stream
from spark_perturb.workloads import experiments as ex
from spark_perturb.workloads import queries_core as core
from spark_perturb.workloads.oracle import KEY, group_estimates, pick_sql

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}
H, EV, PR = core.HALVES, SPECS["value50"].sql(), SPECS["price50"].sql()


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


def ev(spark, d) -> DataFrame:
    return ex.secret_rows(spark, d, "value50")


def li(spark, d) -> DataFrame:
    return ex.secret_rows(spark, d, "price50")


# ---- scans, projections, filters ------------------------------------------------------------------------------------


@query("SELECT l_returnflag, count(*) AS cnt FROM lineitem WHERE l_linenumber = 3 GROUP BY 1")
def scan_prune(spark, d):
    return load(spark, d, "lineitem").filter("l_linenumber = 3").groupBy("l_returnflag").agg(F.count("*").alias("cnt"))


@query(f"SELECT * FROM ({PR})")
def project_bins(spark, d):
    return li(spark, d)


@query(f"SELECT row_key, code FROM ({PR}) WHERE l_returnflag = 'R' AND l_linenumber = 3")
def filter_condition(spark, d):
    return li(spark, d).filter(condition({"l_returnflag": "R", "l_linenumber": 3})).select("row_key", "code")


@query("SELECT o_orderkey FROM orders WHERE o_orderdate >= DATE '1995-01-01' AND o_orderdate < DATE '1996-01-01' AND o_orderpriority IN ('1-URGENT', '2-HIGH')")
def filter_in_range(spark, d):
    o = load(spark, d, "orders", "o_orderkey", "o_orderdate", "o_orderpriority")
    lo, hi = F.lit("1995-01-01").cast("timestamp_ntz"), F.lit("1996-01-01").cast("timestamp_ntz")
    return o.filter((F.col("o_orderdate") >= lo) & (F.col("o_orderdate") < hi) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")).select("o_orderkey")


@query("SELECT coalesce(quality, -1)::INT AS code, count(*) AS cnt, count(*) FILTER (toxic IS NOT DISTINCT FROM NULL) AS unknown FROM documents LEFT JOIN labels USING (doc_id) GROUP BY 1")
def filter_null_safe(spark, d):
    j = load(spark, d, "documents", "doc_id").join(load(spark, d, "labels"), "doc_id", "left").withColumn("code", F.col("quality").cast("int"))
    return with_null_policy(j, "category").groupBy("code").agg(F.count("*").alias("cnt"), F.count(F.when(F.col("toxic").eqNullSafe(F.lit(None)), 1)).alias("unknown"))


@query(f"WITH base AS ({EV}) SELECT event_type, code, count(*) AS act FROM base GROUP BY 1, 2 HAVING count(*) >= 0.005::DOUBLE * (SELECT count(*) FROM base)")
def filter_selectivity(spark, d):
    rows = ev(spark, d)
    g = rows.groupBy("event_type", "code").agg(F.count("*").alias("act"))
    return g.filter(F.col("act") >= 0.005 * rows.count())


# ---- joins ----------------------------------------------------------------------------------------------------------


@query("WITH dict AS (SELECT event_type, (row_number() OVER (ORDER BY event_type) - 1)::INT AS code FROM (SELECT DISTINCT event_type FROM events)) SELECT event_id, code FROM events JOIN dict USING (event_type)")
def join_broadcast_dictionary(spark, d):
    e = load(spark, d, "events", "event_id", "event_type")
    return e.join(F.broadcast(publish.dictionary(e, "event_type")), "event_type").select("event_id", "code")


@query(f"WITH {H} SELECT row_key, round(keep, 6) AS keep FROM pub JOIN par USING (sub_id)")
def join_broadcast_plan(spark, d):
    _, pub, plan = core.halves_release(spark, d)
    return pub.join(F.broadcast(plan.select("sub_id", "keep")), "sub_id").select("row_key", F.round("keep", 6).alias("keep"))


_AE = f"a AS (SELECT event_type, code, count(*) AS act FROM base GROUP BY 1, 2), e AS (SELECT event_type, code, est FROM {group_estimates(['event_type'])})"


def _act_est(spark, d, hint):
    assigned, pub, plan = core.halves_release(spark, d)
    act = assigned.groupBy("event_type", "code").agg(F.count("*").alias("act"))
    return act.hint(hint).join(estimate.estimate_group_by(pub, plan, ["event_type"]), ["event_type", "code"])


@query(f"WITH {H}, {_AE} SELECT event_type, code, act, round(est, 4) AS est FROM a JOIN e USING (event_type, code)")
def join_merge_act_est(spark, d):
    return _act_est(spark, d, "merge").withColumn("est", F.round("est", 4))


@query(ORACLE_SQL["join_merge_act_est"])
def join_shuffle_hash_cells(spark, d):
    return _act_est(spark, d, "shuffle_hash").withColumn("est", F.round("est", 4))


@query("SELECT n_name, c_mktsegment, count(*) AS cnt, count(DISTINCT l_orderkey) AS orders FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1, 2")
def join_microdata_view(spark, d):
    return ex.star_view(spark, d).groupBy("n_name", "c_mktsegment").agg(F.count("*").alias("cnt"), F.countDistinct("l_orderkey").alias("orders"))


@query(f"WITH b AS ({EV}), r AS (SELECT row_key, code, row_number() OVER (PARTITION BY code ORDER BY {uniform_sql(KEY, 'place', 'row_key')}, row_key) - 1 AS rank FROM b), q AS (SELECT code, count(*) AS f FROM b GROUP BY 1) SELECT row_key, CASE WHEN rank < f // 2 THEN 0 ELSE 1 END AS half FROM r JOIN q USING (code)")
def join_rank_quota(spark, d):
    rows = ev(spark, d).select("row_key", "code")
    h = publish.histogram(rows)
    cut = F.expr("freq div 2")
    q = h.select(F.col("code").alias("q"), F.lit(0).alias("half"), F.lit(0).cast("long").alias("lo"), cut.alias("hi")).unionByName(h.select(F.col("code").alias("q"), F.lit(1).alias("half"), cut.alias("lo"), F.col("freq").alias("hi")))
    r = publish.ranked(rows, KEY, "rank")
    return r.join(F.broadcast(q), (F.col("code") == F.col("q")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))).select("row_key", "half")


_EDGES = [(0, 16), (16, 80), (80, 120), (120, 1000000)]


@query("SELECT event_id, lo, hi FROM events JOIN (SELECT * FROM (VALUES (0, 16), (16, 80), (80, 120), (120, 1000000)) t(lo, hi)) ON value >= lo AND value < hi")
def join_value_edges(spark, d):
    edges = spark.createDataFrame(_EDGES, "lo int, hi int")
    return load(spark, d, "events", "event_id", "value").join(F.broadcast(edges), (F.col("value") >= F.col("lo")) & (F.col("value") < F.col("hi"))).select("event_id", "lo", "hi")


_ASK = [(1, "click", None), (2, None, 3), (3, "error", 5), (4, None, None)]


@query(f"WITH b AS ({EV}), c AS (SELECT event_type, user7, count(*) AS cnt FROM b GROUP BY 1, 2) SELECT qid, sum(cnt)::BIGINT AS act FROM (VALUES (1, 'click', NULL), (2, NULL, 3), (3, 'error', 5), (4, NULL, NULL)) q(qid, e, u) JOIN c ON (e IS NULL OR e = event_type) AND (u IS NULL OR u = user7) GROUP BY 1")
def join_wildcard_pool(spark, d):
    cells = ev(spark, d).groupBy("event_type", "user7").agg(F.count("*").alias("cnt"))
    q = F.broadcast(spark.createDataFrame(_ASK, "qid int, e string, u int"))
    return cells.join(q, (F.col("e").isNull() | (F.col("e") == F.col("event_type"))) & (F.col("u").isNull() | (F.col("u") == F.col("user7")))).groupBy("qid").agg(F.sum("cnt").alias("act"))


@query(f"WITH {H}, {_AE} SELECT event_type, code, round(est, 4) AS est FROM e WHERE EXISTS (SELECT 1 FROM a WHERE a.event_type = e.event_type AND a.code = e.code AND act >= 0.005::DOUBLE * (SELECT count(*) FROM base))")
def join_semi_pass_pool(spark, d):
    assigned, pub, plan = core.halves_release(spark, d)
    passing = assigned.groupBy("event_type", "code").agg(F.count("*").alias("act")).filter(F.col("act") >= 0.005 * assigned.count())
    return estimate.estimate_group_by(pub, plan, ["event_type"]).join(passing, ["event_type", "code"], "left_semi").withColumn("est", F.round("est", 4))


@query(f"WITH {H}, d AS (SELECT sub_id, unnest(domain) AS code FROM par) SELECT sub_id, code FROM (SELECT DISTINCT sub_id FROM par), (SELECT DISTINCT code FROM hist) EXCEPT SELECT sub_id, code FROM d")
def join_anti_missing(spark, d):
    return audit.missing_values(core.halves_release(spark, d)[2])


@query(f"WITH {H}, d AS (SELECT sub_id, unnest(domain) AS code FROM par), o AS (SELECT sub_id, y, count(*) AS cnt FROM pub WHERE event_type = 'error' AND user7 = 2 GROUP BY 1, 2) SELECT d.sub_id, code, coalesce(cnt, 0) AS cnt FROM d LEFT JOIN o ON d.sub_id = o.sub_id AND code = y")
def join_outer_zero_counts(spark, d):
    _, pub, plan = core.halves_release(spark, d)
    dom = plan.select("sub_id", F.explode("domain").alias("code"))
    o = pub.filter("event_type = 'error' AND user7 = 2").groupBy("sub_id", F.col("y").alias("code")).agg(F.count("*").alias("cnt"))
    return dom.join(o, ["sub_id", "code"], "left").withColumn("cnt", F.coalesce("cnt", F.lit(0)))


@query(f"WITH {H}, o AS (SELECT y AS code, count(*) AS after FROM pub GROUP BY 1) SELECT coalesce(h.code, o.code) AS code, coalesce(freq, 0) AS before, coalesce(after, 0) AS after FROM hist h FULL JOIN o ON h.code = o.code")
def join_full_compare(spark, d):
    assigned, pub, _ = core.halves_release(spark, d)
    o = pub.groupBy(F.col("y").alias("code")).agg(F.count("*").alias("after"))
    return publish.histogram(assigned).join(o, "code", "full").select("code", F.coalesce("freq", F.lit(0)).alias("before"), F.coalesce("after", F.lit(0)).alias("after"))


@query(core.ORACLE_SQL["transition_matrix"])
def join_cross_matrix(spark, d):
    return core.transition_matrix(spark, d)


_VERSIONS = "(SELECT * FROM (VALUES (1, TIMESTAMP '2024-01-05 00:00:00'), (2, TIMESTAMP '2024-01-12 00:00:00'), (3, TIMESTAMP '2024-01-20 12:00:00')) t(version, since))"


@query(f"SELECT event_id, version FROM events ASOF LEFT JOIN {_VERSIONS} v ON ts >= since")
def join_asof_plan(spark, d):
    v = spark.sql("SELECT * FROM VALUES (1, TIMESTAMP_NTZ '2024-01-05 00:00:00'), (2, TIMESTAMP_NTZ '2024-01-12 00:00:00'), (3, TIMESTAMP_NTZ '2024-01-20 12:00:00') AS t(version, since)")
    return stream.plan_at(load(spark, d, "events", "event_id", "ts"), v).select("event_id", "version")


@query("SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTES")
def join_interval_events(spark, d):
    e = load(spark, d, "events", "event_id", "user_id", "ts")
    return stream.near_events(e, e).select(F.col("a.event_id").alias("first"), F.col("b.event_id").alias("second"))


@query(core.ORACLE_SQL["overlap_matrix"])
def join_self_overlap(spark, d):
    return core.overlap_matrix(spark, d)


# ---- aggregation ----------------------------------------------------------------------------------------------------


@query(f"SELECT code, count(*) AS freq FROM ({PR}) GROUP BY 1")
def agg_histogram(spark, d):
    return publish.histogram(li(spark, d))


@query(f"SELECT code, min(row_key) AS low, max(row_key) AS high FROM ({EV}) GROUP BY 1")
def agg_sort_based(spark, d):
    return ev(spark, d).groupBy("code").agg(F.min_by("row_key", "row_key").alias("low"), F.max_by("row_key", "row_key").alias("high"))


@query(f"WITH {H} SELECT event_type, count(*) AS size, count(*) FILTER (y = 20) AS cnt FROM pub GROUP BY 1")
def agg_conditional(spark, d):
    return core.halves_release(spark, d)[1].groupBy("event_type").agg(F.count("*").alias("size"), F.count_if(F.col("y") == 20).alias("cnt"))


@query("SELECT count(DISTINCT l_partkey) AS partkey, count(DISTINCT l_suppkey) AS suppkey, count(DISTINCT l_quantity) AS quantity FROM lineitem")
def agg_domain_size(spark, d):
    return load(spark, d, "lineitem").agg(F.countDistinct("l_partkey").alias("partkey"), F.countDistinct("l_suppkey").alias("suppkey"), F.countDistinct("l_quantity").alias("quantity"))


@query()
def agg_domain_size_approx(spark, d):
    return load(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("partkey"), F.hll_sketch_estimate(F.hll_sketch_agg("l_suppkey")).alias("suppkey"))


_ERR = f"WITH {H}, {_AE}, r AS (SELECT event_type, code, round(abs(act - est) / act, 9) AS rel_err FROM a JOIN e USING (event_type, code))"


def _errors(spark, d):
    return _act_est(spark, d, "merge").select("event_type", "code", F.round(F.abs(F.col("act") - F.col("est")) / F.col("act"), 9).alias("rel_err"))


@query(_ERR + " SELECT count(*) AS n, round(avg(rel_err), 6) AS mean, round(stddev_samp(rel_err), 6) AS sd, round(quantile_cont(rel_err, 0.5), 6) AS median, round(max(rel_err), 6) AS worst FROM r")
def agg_summary(spark, d):
    s = measure.summarize(_errors(spark, d))
    return s.select("n", *(F.round(c, 6).alias(c) for c in ("mean", "sd", "median", "worst")))


@query(f"WITH {H} SELECT sub_id, array_to_string(list(code ORDER BY code), ',') AS domain, max(cnt)::BIGINT AS top FROM cnts GROUP BY 1")
def agg_collect_domain(spark, d):
    assigned, _, _ = core.halves_release(spark, d)
    c = assigned.groupBy("sub_id", "code").agg(F.count("*").alias("cnt"))
    g = c.groupBy("sub_id").agg(F.array_sort(F.collect_set("code")).alias("domain"), F.map_from_entries(F.collect_list(F.struct("code", "cnt"))).alias("counts"))
    return g.select("sub_id", F.array_join(F.col("domain").cast("array<string>"), ",").alias("domain"), F.array_max(F.map_values("counts")).alias("top"))


@query(f"WITH b AS ({EV}) SELECT event_type, user7, count(*) AS cnt, grouping(event_type, user7)::BIGINT AS gid FROM b GROUP BY GROUPING SETS ((event_type, user7), (event_type), (user7), ())")
def gs_pool(spark, d):
    ev(spark, d).createOrReplaceTempView("sp_gs_rows")
    return spark.sql("SELECT event_type, user7, count(*) AS cnt, grouping_id(event_type, user7) AS gid FROM sp_gs_rows GROUP BY GROUPING SETS ((event_type, user7), (event_type), (user7), ())")


@query(f"WITH b AS ({PR}) SELECT l_returnflag, l_linestatus, l_linenumber, count(*) AS cnt FROM b GROUP BY CUBE (l_returnflag, l_linestatus, l_linenumber)")
def cube_pool(spark, d):
    return li(spark, d).cube("l_returnflag", "l_linestatus", "l_linenumber").agg(F.count("*").alias("cnt"))


@query("SELECT r_name, n_name, c_mktsegment, count(*) AS cnt FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name, c_mktsegment)")
def rollup_pool(spark, d):
    c, n, r = load(spark, d, "customer"), load(spark, d, "nation"), load(spark, d, "region")
    return c.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).rollup("r_name", "n_name", "c_mktsegment").agg(F.count("*").alias("cnt"))


# ---- windows, order, sets -------------------------------------------------------------------------------------------


@query(f"WITH h AS (SELECT code, count(*) AS freq FROM ({EV}) GROUP BY 1) SELECT code, freq, row_number() OVER (ORDER BY freq DESC, code) AS place, rank() OVER (ORDER BY freq DESC) AS rnk, dense_rank() OVER (ORDER BY freq DESC) AS dense FROM h")
def win_rank_values(spark, d):
    w, t = Window.orderBy(F.desc("freq"), "code"), Window.orderBy(F.desc("freq"))
    return publish.histogram(ev(spark, d)).select("code", "freq", F.row_number().over(w).alias("place"), F.rank().over(t).alias("rnk"), F.dense_rank().over(t).alias("dense"))


@query(_ERR + " SELECT event_type, code, ntile(10) OVER (ORDER BY rel_err, event_type, code) AS decile, round(percent_rank() OVER (ORDER BY rel_err, event_type, code), 9) AS rank_share FROM r")
def win_ntile(spark, d):
    return measure.deciles(_errors(spark, d), "event_type", "code").select("event_type", "code", "decile", F.round("rank_share", 9).alias("rank_share"))


@query(core._CARVE + " SELECT block, e.c AS code, coalesce(sum(e.k) OVER (PARTITION BY e.c ORDER BY block ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS lo, (sum(e.k) OVER (PARTITION BY e.c ORDER BY block))::BIGINT AS hi FROM b")
def win_prefix_quota(spark, d):
    w = Window.partitionBy("code").orderBy("block")
    b = core.carve_blocks(spark, d)
    return b.select("block", "code", F.coalesce(F.sum("cnt").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("lo"), F.sum("cnt").over(w).alias("hi"))


@query("WITH c AS (SELECT cast(ts AS date) AS day, count(*) AS n, count(*) FILTER (event_type = 'click') AS k FROM events GROUP BY 1) SELECT cast(day AS varchar) AS day, round(sum(k) OVER (ORDER BY day ROWS BETWEEN 6 PRECEDING AND CURRENT ROW)::DOUBLE / sum(n) OVER (ORDER BY day ROWS BETWEEN 6 PRECEDING AND CURRENT ROW)::DOUBLE, 6) AS share FROM c")
def win_moving_share(spark, d):
    c = load(spark, d, "events").groupBy(F.to_date("ts").alias("day")).agg(F.count("*").alias("n"), F.count_if(F.col("event_type") == "click").alias("k"))
    w = Window.orderBy("day").rowsBetween(-6, 0)
    return c.select(F.col("day").cast("string").alias("day"), F.round(F.sum("k").over(w) / F.sum("n").over(w), 6).alias("share"))


@query(core._CARVE + ", g AS (SELECT block, list(e.c ORDER BY e.c) AS dom FROM b GROUP BY 1) SELECT block, CASE WHEN lag(dom) OVER (ORDER BY block) IS NOT NULL THEN len(list_intersect(dom, lag(dom) OVER (ORDER BY block)))::INT END AS shared, first_value(len(dom)) OVER (ORDER BY block)::INT AS first_size FROM g")
def win_neighbour_overlap(spark, d):
    g = core.carve_blocks(spark, d).groupBy("block").agg(F.array_sort(F.collect_set("code")).alias("dom"))
    w = Window.orderBy("block")
    prev = F.lag("dom").over(w)
    return g.select("block", F.when(prev.isNotNull(), F.size(F.array_intersect("dom", prev))).alias("shared"), F.first_value(F.size("dom")).over(w).alias("first_size"))


@query(f"WITH h AS (SELECT event_type, code, count(*) AS freq FROM ({EV}) GROUP BY 1, 2) SELECT event_type, code, round(freq::DOUBLE / sum(freq) OVER (PARTITION BY event_type)::DOUBLE, 9) AS share FROM h")
def win_share(spark, d):
    h = ev(spark, d).groupBy("event_type", "code").agg(F.count("*").alias("freq"))
    return h.select("event_type", "code", F.round(F.col("freq") / F.sum("freq").over(Window.partitionBy("event_type")), 9).alias("share"))


@query(f"SELECT code, count(*) AS freq FROM ({PR}) GROUP BY 1 ORDER BY freq DESC, code")
def sort_total(spark, d):
    return publish.histogram(li(spark, d)).orderBy(F.desc("freq"), "code")


@query(f"SELECT code, count(*) AS freq FROM ({PR}) GROUP BY 1 ORDER BY freq DESC, code LIMIT 14")
def topk_values(spark, d):
    return publish.histogram(li(spark, d)).orderBy(F.desc("freq"), "code").limit(14)


@query(_ERR + " SELECT * FROM r ORDER BY rel_err DESC, event_type, code LIMIT 20")
def topk_error(spark, d):
    return measure.worst(_errors(spark, d), 20, "event_type", "code")


@query(f"WITH {H} SELECT sub_id, code, cnt FROM (SELECT *, row_number() OVER (PARTITION BY sub_id ORDER BY cnt DESC, code) AS k FROM cnts) WHERE k <= 3")
def topk_per_group(spark, d):
    assigned, _, _ = core.halves_release(spark, d)
    c = assigned.groupBy("sub_id", "code").agg(F.count("*").alias("cnt"))
    return c.withColumn("k", F.row_number().over(Window.partitionBy("sub_id").orderBy(F.desc("cnt"), "code"))).filter("k <= 3").drop("k")


@query(f"WITH {H} SELECT code, sum(cnt)::BIGINT AS freq FROM (SELECT code, cnt FROM cnts WHERE sub_id = 0 UNION ALL SELECT code, cnt FROM cnts WHERE sub_id = 1) GROUP BY 1")
def setop_union(spark, d):
    assigned, _, _ = core.halves_release(spark, d)
    c = [assigned.filter(F.col("sub_id") == k).groupBy("code").agg(F.count("*").alias("cnt")) for k in (0, 1)]
    return c[0].unionByName(c[1]).groupBy("code").agg(F.sum("cnt").alias("freq"))


def _domains(spark, d):
    p = core.halves_release(spark, d)[2].select("sub_id", F.explode("domain").alias("code"))
    return [p.filter(F.col("sub_id") == k).select("code") for k in (0, 1)]


@query(f"WITH {H} SELECT unnest(domain) AS code FROM par WHERE sub_id = 0 INTERSECT SELECT unnest(domain) FROM par WHERE sub_id = 1")
def setop_intersect(spark, d):
    a, b = _domains(spark, d)
    return a.intersect(b)


@query(f"WITH {H} SELECT code FROM hist EXCEPT SELECT unnest(domain) FROM par WHERE sub_id = 0")
def setop_except(spark, d):
    rows = ev(spark, d)
    return rows.select("code").distinct().subtract(_domains(spark, d)[0])


@query(f"WITH {H} SELECT row_key, event_type FROM base EXCEPT ALL SELECT row_key, event_type FROM pub")
def setop_public_unchanged(spark, d):
    """Public columns are published as they are: nothing is left."""
    assigned, pub, _ = core.halves_release(spark, d)
    return assigned.select("row_key", "event_type").exceptAll(pub.select("row_key", "event_type"))


@query(f"WITH b AS ({EV}) SELECT code, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error FROM b GROUP BY 1")
def pivot_methods(spark, d):
    p = ev(spark, d).groupBy("code").pivot("event_type", ["click", "error"]).agg(F.count(F.lit(1)))
    return p.select("code", F.coalesce("click", F.lit(0)).alias("click"), F.coalesce("error", F.lit(0)).alias("error"))


@query(f"WITH b AS ({EV}), p AS (SELECT code, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error FROM b GROUP BY 1) SELECT code, 'click' AS kind, click AS cnt FROM p UNION ALL SELECT code, 'error', error FROM p")
def unpivot_methods(spark, d):
    return pivot_methods(spark, d).unpivot(["code"], ["click", "error"], "kind", "cnt")


_SUB = {
    "subquery_scalar": "SELECT code, count(*) AS freq, (SELECT count(*) FROM {t}) AS n FROM {t} GROUP BY code",
    "subquery_exists": "SELECT DISTINCT code FROM {t} x WHERE EXISTS (SELECT 1 FROM {t} y WHERE y.code = x.code AND y.event_type = 'error')",
    "subquery_correlated": "SELECT event_type, code, count(*) AS freq FROM {t} x GROUP BY event_type, code HAVING count(*) = (SELECT max(f) FROM (SELECT event_type AS e, code, count(*) AS f FROM {t} GROUP BY event_type, code) z WHERE z.e = x.event_type)",
}
for _name, _text in _SUB.items():

    def _run(spark, d, text=_text):
        ev(spark, d).createOrReplaceTempView("sp_sub_rows")
        return spark.sql(text.format(t="sp_sub_rows"))

    QUERIES[_name] = _run
    ORACLE_SQL[_name] = f"WITH b AS ({EV}) " + _text.format(t="b")


@query(f"SELECT row_key, code FROM ({EV}) WHERE {uniform_sql('sample', 'size', 'row_key')} < 0.4")
def digest_sample(spark, d):
    return ex.sample(ev(spark, d), 0.4).select("row_key", "code")


@query()
def stratified_sample(spark, d):
    return ev(spark, d).sampleBy("code", {c: 0.5 for c in range(50)}, seed=7).groupBy("code").count()


@query("SELECT count(DISTINCT text) AS texts, count(*) AS rows FROM documents")
def dedup_rows(spark, d):
    t = load(spark, d, "documents", "text")
    return t.groupBy(F.sha2("text", 256).alias("k")).agg(F.count("*").alias("c")).agg(F.count("*").alias("texts"), F.sum("c").alias("rows"))


# ---- functions ------------------------------------------------------------------------------------------------------


@query(f"SELECT event_id, {uniform_sql('k', 'u', 'cast(event_id as string)')} AS u FROM events")
def fn_digest_uniform(spark, d):
    return load(spark, d, "events", "event_id").select("event_id", uniform("k", "u", F.col("event_id").cast("string")).alias("u"))


@query()
def fn_hash_bucket(spark, d):
    return load(spark, d, "events", "event_id").select("event_id", bucket("k", F.col("event_id").cast("string"), 16).alias("bucket"))


@query("SELECT p_partkey, lower(trim(p_type)) AS kind, regexp_replace(lower(p_brand), '[^a-z0-9]+', '-', 'g') AS brand, substring(p_type, 1, 3) AS head, split_part(p_name, ' ', 1) AS word FROM part")
def fn_string_norm(spark, d):
    p = load(spark, d, "part", "p_partkey", "p_type", "p_brand", "p_name")
    return p.select("p_partkey", F.lower(F.trim("p_type")).alias("kind"), F.regexp_replace(F.lower("p_brand"), "[^a-z0-9]+", "-").alias("brand"), F.substring("p_type", 1, 3).alias("head"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("word"))


@query("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host FROM pages")
def fn_url_host(spark, d):
    return load(spark, d, "pages", "page_id", "url").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host"))


@query("SELECT event_id, year(ts)::INT AS y, month(ts)::INT AS m, quarter(ts)::INT AS q, hour(ts)::INT AS h, cast(cast(ts AS date) AS varchar) AS day, datediff('day', DATE '2024-01-01', cast(ts AS date))::INT AS since FROM events")
def fn_date_bins(spark, d):
    e = load(spark, d, "events", "event_id", "ts")
    return e.select("event_id", F.year("ts").alias("y"), F.month("ts").alias("m"), F.quarter("ts").alias("q"), F.hour("ts").alias("h"), F.to_date("ts").cast("string").alias("day"), F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("since"))


@query("SELECT p_partkey, round(ln(p_retailprice), 9) AS l, round(exp(-p_size / 10.0::DOUBLE), 9) AS e, round(sqrt(p_retailprice), 9) AS s, round(pow(p_size, 2), 3) AS p, greatest(p_size, 10) AS g, least(p_size, 10) AS k, abs(p_size - 25) AS a FROM part")
def fn_math_bounds(spark, d):
    p = load(spark, d, "part", "p_partkey", "p_retailprice", "p_size")
    s = F.col("p_size")
    return p.select("p_partkey", F.round(F.log("p_retailprice"), 9).alias("l"), F.round(F.exp(-s / F.lit(10.0)), 9).alias("e"), F.round(F.sqrt("p_retailprice"), 9).alias("s"), F.round(F.pow(s, 2), 3).alias("p"), F.greatest(s, F.lit(10)).alias("g"), F.least(s, F.lit(10)).alias("k"), F.abs(s - 25).alias("a"))


@query("SELECT o_orderkey, cast(floor(o_totalprice / 10000) as int) AS step, CASE WHEN o_totalprice < 50000 THEN 0 WHEN o_totalprice < 150000 THEN 1 ELSE 2 END AS band, least(greatest(cast(floor((o_totalprice - 0) / 5000) as bigint) + 1, 0), 101) AS slot FROM orders WHERE o_totalprice >= 0")
def fn_bins(spark, d):
    o = load(spark, d, "orders", "o_orderkey", "o_totalprice").filter("o_totalprice >= 0")
    v = F.col("o_totalprice")
    return o.select("o_orderkey", F.floor(v / 10000).cast("int").alias("step"), F.when(v < 50000, 0).when(v < 150000, 1).otherwise(2).alias("band"), F.width_bucket(v, F.lit(0.0), F.lit(500000.0), F.lit(100)).alias("slot"))


@query(f"WITH {H} SELECT sub_id, len(domain)::INT AS m, domain[1] AS first, list_contains(domain, 25) AS has, coalesce(list_position(domain, 25), 0)::BIGINT AS at FROM par")
def fn_array_domain(spark, d):
    p = core.halves_release(spark, d)[2]
    return p.select("sub_id", F.size("domain").alias("m"), F.element_at("domain", 1).alias("first"), F.array_contains("domain", 25).alias("has"), F.array_position("domain", 25).alias("at"))


@query(f"WITH {H}, x AS (SELECT a.domain AS p, b.domain AS q FROM par a, par b WHERE a.sub_id = 0 AND b.sub_id = 1) SELECT len(list_intersect(p, q))::INT AS both_n, len(list_distinct(list_concat(p, q)))::INT AS any_n, len(list_filter(p, lambda v: NOT list_contains(q, v)))::INT AS only_n, list_has_any(p, q) AS meet FROM x")
def fn_array_ops(spark, d):
    p = core.halves_release(spark, d)[2]
    x = p.filter("sub_id = 0").select(F.col("domain").alias("p")).crossJoin(p.filter("sub_id = 1").select(F.col("domain").alias("q")))
    return x.select(F.size(F.array_intersect("p", "q")).alias("both_n"), F.size(F.array_union("p", "q")).alias("any_n"), F.size(F.array_except("p", "q")).alias("only_n"), F.arrays_overlap("p", "q").alias("meet"))


@query(f"WITH {H}, h AS (SELECT sub_id, list(cnt ORDER BY code) AS c FROM cnts GROUP BY 1) SELECT sub_id, list_sum(c)::BIGINT AS total, len(list_filter(c, lambda v: v > 100))::INT AS large, list_sum(list_transform(c, lambda v: v * v))::BIGINT AS squares FROM h")
def fn_array_hof(spark, d):
    assigned, _, _ = core.halves_release(spark, d)
    h = assigned.groupBy("sub_id", "code").agg(F.count("*").alias("cnt")).groupBy("sub_id").agg(F.collect_list("cnt").alias("c"))
    zero = F.lit(0).cast("long")
    return h.select("sub_id", F.aggregate("c", zero, lambda a, v: a + v).alias("total"), F.size(F.filter("c", lambda v: v > 100)).alias("large"), F.aggregate(F.transform("c", lambda v: v * v), zero, lambda a, v: a + v).alias("squares"))


@query(f"WITH {H} SELECT sub_id, unnest(domain) AS code, unnest(range(0, len(domain)))::INT AS at FROM par")
def fn_explode(spark, d):
    return core.halves_release(spark, d)[2].select("sub_id", F.posexplode("domain").alias("at", "code"))


@query(f"WITH {H} SELECT sub_id, sum(cnt)::BIGINT AS total, count(*) FILTER (cnt > 100)::INT AS large, max(cnt) FILTER (code = 25)::BIGINT AS at25 FROM cnts GROUP BY 1")
def fn_map_counts(spark, d):
    assigned, _, _ = core.halves_release(spark, d)
    c = assigned.groupBy("sub_id", "code").agg(F.count("*").alias("cnt")).groupBy("sub_id").agg(F.map_from_entries(F.collect_list(F.struct("code", "cnt"))).alias("m"))
    return c.select("sub_id", F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, v: a + v).alias("total"), F.size(F.map_filter("m", lambda k, v: v > 100)).alias("large"), F.try_element_at("m", F.lit(25)).alias("at25"))


@query("SELECT event_id, cast(json_extract_string(props, '$.k') as int) AS k FROM events")
def fn_json_secret(spark, d):
    return load(spark, d, "events", "event_id", "props").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'neg' WHEN c_acctbal < 5000 THEN 'low' ELSE 'high' END AS band, nullif(c_nationkey, 3) AS nation, coalesce(nullif(c_nationkey, 3), -1) AS filled FROM customer")
def fn_conditional(spark, d):
    c = load(spark, d, "customer", "c_custkey", "c_acctbal", "c_nationkey")
    none = F.nullif("c_nationkey", F.lit(3))
    return c.select("c_custkey", F.when(F.col("c_acctbal") < 0, "neg").when(F.col("c_acctbal") < 5000, "low").otherwise("high").alias("band"), none.alias("nation"), F.coalesce(none, F.lit(-1)).alias("filled"))


@query(
    f"WITH base AS (SELECT cast(vec_id as string) AS row_key, embedding, label::INT AS code FROM embeddings), dom AS (SELECT list(DISTINCT code ORDER BY code) AS domain FROM base) "
    f"SELECT row_key, {pick_sql('0.3::DOUBLE')} AS y, len(embedding)::INT AS dims, round(list_sum(list_transform(embedding, lambda v: v::DOUBLE)), 3) AS total FROM base, dom"
)
def fn_vector_public(spark, d):
    """An array column passes through a release of ``label`` unchanged."""
    e = load(spark, d, "embeddings")
    rows = e.select(F.col("vec_id").cast("string").alias("row_key"), "embedding", F.col("label").cast("int").alias("code"))
    domain = sorted(publish.collect_histogram(rows))
    out = publish.randomize_whole(rows, domain, 0.3, KEY)
    return out.select("row_key", "y", F.size("embedding").alias("dims"), F.round(F.aggregate("embedding", F.lit(0.0), lambda a, v: a + v), 3).alias("total"))


# ---- windows over time: the batch twins of the streams --------------------------------------------------------------


_TS = f"pub2 AS (SELECT pub.*, ts FROM pub JOIN events ON row_key = cast(event_id as string))"


def _timed(spark, d):
    assigned, pub, plan = core.halves_release(spark, d)
    t = load(spark, d, "events").select(F.col("event_id").cast("string").alias("k"), F.col("ts").cast("timestamp").alias("ts"))
    return pub.join(t, F.col("row_key") == F.col("k")).drop("k"), plan


def _window_sql(start: str, length: str, rows: str = "pub2") -> str:
    return (
        f"cells AS (SELECT {start} AS start, sub_id, y, count(*) AS cnt FROM {rows} GROUP BY ALL), sizes AS (SELECT start, sub_id, sum(cnt)::BIGINT AS size FROM cells GROUP BY 1, 2), "
        "grid AS (SELECT s.*, p.m, p.amp, unnest(p.domain) AS code FROM sizes s JOIN par p USING (sub_id)) "
        f"SELECT strftime(g.start, '%Y-%m-%d %H:%M:%S') AS start, g.code, round(sum(((m - 1 + amp) * coalesce(cnt, 0) - size) / (amp - 1)), 4) AS est FROM grid g LEFT JOIN cells c ON g.start = c.start AND g.sub_id = c.sub_id AND code = y GROUP BY 1, 2"
    )


def _stamped(est: DataFrame) -> DataFrame:
    return est.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "code", F.round("est", 4).alias("est"))


@query(f"WITH {H}, {_TS}, {_window_sql('date_trunc(' + chr(39) + 'day' + chr(39) + ', ts)', '1 day')}")
def win_tumbling_est(spark, d):
    pub, plan = _timed(spark, d)
    return _stamped(stream.cells_to_estimates(stream.windowed_cells(pub, "1 day"), plan))


@query(f"WITH {H}, {_TS}, pub3 AS (SELECT *, date_trunc('day', ts) - k * INTERVAL 1 DAY AS day FROM pub2, (SELECT unnest([0, 1]) AS k)), {_window_sql('day', '2 days', 'pub3')}")
def win_sliding_est(spark, d):
    pub, plan = _timed(spark, d)
    return _stamped(stream.cells_to_estimates(stream.windowed_cells(pub, "2 days", "1 day"), plan))


_SESSIONS = (
    "g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY event_type ORDER BY ts) < INTERVAL 2 HOURS THEN 0 ELSE 1 END AS fresh FROM pub2), "
    "s AS (SELECT *, sum(fresh) OVER (PARTITION BY event_type ORDER BY ts, fresh DESC ROWS UNBOUNDED PRECEDING) AS k FROM g), "
    "pub3 AS (SELECT *, min(ts) OVER (PARTITION BY event_type, k) AS begins FROM s), "
    "cells AS (SELECT event_type, begins, sub_id, y, count(*) AS cnt FROM pub3 GROUP BY ALL), sizes AS (SELECT event_type, begins, sub_id, sum(cnt)::BIGINT AS size FROM cells GROUP BY ALL), "
    "grid AS (SELECT s.*, p.m, p.amp, unnest(p.domain) AS code FROM sizes s JOIN par p USING (sub_id)) "
    "SELECT g.event_type, strftime(g.begins, '%Y-%m-%d %H:%M:%S') AS start, g.code, round(sum(((m - 1 + amp) * coalesce(cnt, 0) - size) / (amp - 1)), 4) AS est "
    "FROM grid g LEFT JOIN cells c ON g.event_type = c.event_type AND g.begins = c.begins AND g.sub_id = c.sub_id AND code = y GROUP BY 1, 2, 3"
)


@query(f"WITH {H}, {_TS}, {_SESSIONS}")
def win_session_est(spark, d):
    """Histograms of each event type's sessions, two hours apart."""
    pub, plan = _timed(spark, d)
    est = stream.cells_to_estimates(stream.windowed_cells(pub, session="2 hours", by=("event_type",)), plan, by=("event_type",))
    return est.select("event_type", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "code", F.round("est", 4).alias("est"))


@query(f"WITH {H} SELECT sub_id, n, round(attained, 9) AS share, attained >= {1 / 3!r}::DOUBLE AS alarm FROM par")
def drift_monitor(spark, d):
    assigned, _, _ = core.halves_release(spark, d)
    rows = ev(spark, d)
    protected = [r["code"] for r in publish.protected_table(rows, 1 / core.PRIOR).collect()]
    counts = assigned.groupBy("sub_id", "code").agg(F.count("*").alias("cnt"))
    return stream.drift(counts, protected, 1 / 3).withColumn("share", F.round("share", 9))
