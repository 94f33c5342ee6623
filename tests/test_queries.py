"""Queries against their SQL, a few of each kind; the statistical laws of a release."""

import decimal
import math
import os

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from spark_perturb.functions import params
from spark_perturb.operators import audit, bucketize, estimate, measure, publish
from spark_perturb.plans import search
from spark_perturb.sources import plans as sp
from spark_perturb.sources.specs import SPECS, load, read_any, validate, with_null_policy
from spark_perturb.workloads import experiments as ex
from spark_perturb.workloads import plan_sql

NAMES = """whole_randomize keep_limits single_draw_randomize split_randomize amp_grid transition_matrix amplification_check reconstruct_whole
w04_skew_attack w07_order suppress_bias planted_dependence fn_vector_public reconstruct_inverse count_query_single estimate_cube estimation_weights sub_table_params carve_blocks overlap_matrix merge_plan merge_segment_costs
assign_exact publish_degenerate domain_split_risk carve_blocks_partial w11_keep_whole bucketize bucket_estimate rolled_up_groups rolled_up_estimate suppress_cap suppressed_rows posterior_audit posterior_empirical
relative_error_by_selectivity act_vs_est estimate_zscore w05_params w06_blocks w15_skewed w17_groupby udtf_blocks join_asof_plan join_rank_quota
gs_pool win_prefix_quota win_tumbling_est win_session_est fn_digest_uniform fn_array_hof""".split()


def rows_of(df):
    def norm(v):
        if v is None or isinstance(v, float) and math.isnan(v) or str(v) in ("<NA>", "NaT"):
            return None
        return float(v) if isinstance(v, (float, int, decimal.Decimal)) and not isinstance(v, bool) or hasattr(v, "__float__") and not isinstance(v, bool) and type(v).__name__ != "bool" else str(v)

    return sorted((tuple(norm(v) for v in r) for r in df[sorted(df.columns)].itertuples(index=False)), key=str)


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in os.listdir(sf_dir):
        con.sql(f"CREATE VIEW {t.removesuffix('.parquet')} AS SELECT * FROM '{sf_dir}/{t}'")
    return con


@pytest.mark.parametrize("name", NAMES)
def test_same_as_sql(spark, duck, sf_dir, name):
    assert rows_of(entry.queries()[name](spark, sf_dir).toPandas()) == rows_of(duck.sql(entry.oracle_sql()[name]).df())


PLANS = "order_blocks band_stats assign_bucketed assign_bernoulli publish_split_exact strata_plans table3_stats w12_plan_stats bound_ratio bound_coverage w11_keep_by_L plan_counters".split()


@pytest.mark.parametrize("name", PLANS)
def test_plans_same_as_sql(spark, duck, sf_dir, name):
    """SQL carves, orders and cuts from the rows alone."""
    assert rows_of(entry.queries()[name](spark, sf_dir).toPandas()) == rows_of(duck.sql(entry.oracle_sql()[name]).df())


@pytest.mark.parametrize("spec", ["price50", "value50", "value14", "quantity50"])
def test_whole_plan_same_as_sql(spec):
    """Order, cuts and bound at sf0.01, of a column with values over the prior cap, too."""
    con = duckdb.connect()
    for t in ("lineitem", "events"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '/root/testdata/sf0.01/{t}.parquet'")
    base = SPECS[spec].sql()
    plan = search.plan_split(dict(con.sql(f"SELECT code, count(*) FROM ({base}) GROUP BY 1").fetchall()), 1 / 13, 1 / 6)
    found = con.sql(f"WITH RECURSIVE {plan_sql.plan_ctes(base, 13, (6,))} SELECT (SELECT list(block ORDER BY place) FROM placed), (SELECT list(hi - lo ORDER BY lo) FROM runs), (SELECT sum(cost) FROM par)").fetchall()
    assert found == [(plan.order, list(map(len, plan.runs)), pytest.approx(plan.bound))]


def test_errors_same_as_sql(spark, duck, sf_dir):
    """Split, whole and buckets, from the rows to the errors."""
    got = ex.error_by_level(spark, sf_dir, "value50", ex.BALANCED, levels=(6, 3), allocation="rank").toPandas()
    want = duck.sql(plan_sql.error_sql(SPECS["value50"].sql(), SPECS["value50"].public_names, 13, (6, 3), ex.SELECTIVITIES)).df()
    assert rows_of(got.round({"rel_err": 6})) == rows_of(want) and set(want["method"]) == set(ex.METHODS)


@pytest.mark.parametrize("method", ["bucketed", "rank", "bernoulli"])
def test_only_the_fitted_snapshot_is_published(spark, method):
    """Further rows would be dropped beyond the quotas, missing ones would break them."""
    rows = ex.secret_rows(spark, "/root/testdata/sf0.01", "price50")
    p = publish.SplitPublisher(1 / 13, 1 / 6, method=method)
    p.fit(rows.filter(F.xxhash64("row_key") % 2 == 0))
    assert len(p.plan.subs) > 1
    with pytest.raises(publish.SnapshotError, match="60000 rows"):
        p.publish(rows)
    with pytest.raises(publish.SnapshotError):
        p.transform(rows)


def test_unseen_values_are_not_published(spark):
    """A value that the plan has not seen, published as itself, could only be genuine."""
    rows = ex.secret_rows(spark, "/root/testdata/sf0.01", "price50")
    p = publish.SplitPublisher(1 / 13, 1 / 6)
    plan = p.fit_whole(rows.filter("code < 30"))
    with pytest.raises(publish.SnapshotError, match="20 of them unseen"):
        p.publish(rows)
    for domain in (plan.subs[0].domain, [0, 2, 4, 29], []):
        for keep in (0.3, 1.0):
            with pytest.raises(Exception, match="outside the domain"):
                publish.randomize_whole(rows, domain, keep, "k").agg(F.sum("y")).collect()
    known = publish.randomize_whole(rows.filter("code < 30"), plan.subs[0].domain, 0.3, "k")
    assert known.agg(F.max("y")).first()[0] < 30


def test_skewed_set_at_every_level(spark, sf_dir):
    """One sub-table: the split is the whole-domain release, and suppression underestimates what it cuts."""
    e = ex.error_by_level(spark, sf_dir, "value14", ex.SKEWED)
    err = {(r["level"], r["method"], r["selectivity"]): r["rel_err"] for r in e.collect()}
    assert {k[0] for k in err} == {10, 8, 6, 4}
    for level in (10, 8, 6, 4):
        for s in ex.SELECTIVITIES:
            assert err[level, "split", s] == pytest.approx(err[level, "whole", s])
    bias = {r["code"]: r["bias"] for r in entry.queries()["suppress_bias"](spark, sf_dir).collect()}
    assert min(bias.values()) < -0.3 and max(bias.values()) == 0


def test_error_falls_with_size_and_target(spark):
    by_n = ex.error_by_size(spark, "/root/testdata/sf0.01", "value50", ex.BALANCED, 6, shares=(0.2, 1.0)).filter("selectivity = 0.005 and method != 'buckets'").collect()
    err = {}
    for r in sorted(by_n, key=lambda r: r["rows"]):
        err.setdefault(r["method"], []).append(r["rel_err"])
    assert all(v[0] > v[1] for v in err.values())
    by_l = ex.error_by_level(spark, "/root/testdata/sf0.01", "value50", ex.BALANCED, levels=(6, 3)).filter("selectivity = 0.005").collect()
    err = {(r["method"], r["level"]): r["rel_err"] for r in by_l}
    assert err["split", 3] < err["split", 6] < err["whole", 6] and err["split", 3] < err["whole", 3]


def test_points_and_run_times(spark, sf_dir):
    points = ex.scatter_points(spark, sf_dir, "value50", 1 / 13, 6).collect()
    assert {r["method"] for r in points} == set(ex.METHODS) and min(r["act"] for r in points) >= 1
    times = ex.timed_by_size(spark, sf_dir, "price50", 1 / 13, 6, shares=(0.5, 1.0))
    assert len(times) == 6 and all(t > 0 for _, _, t in times) and {n for n, _, _ in times} >= {6000}


def test_sql_functions_and_arrow_randomizer(spark):
    from spark_perturb.functions import udf

    udf.register_sql(spark)
    r = spark.sql("SELECT keep_of(50, 5.0D) AS keep, estimate_of(30, 100, 6, 4) AS est").first()
    assert r["keep"] == pytest.approx(params.solve_keep(50, 5)) and r["est"] == pytest.approx(params.estimate(30, 100, 6, 4))
    blocks = spark.sql("SELECT * FROM blocks_of(array(1, 2, 3), array(2L, 2L, 1L), 2)").collect()
    assert sum(b["cnt"] for b in blocks) == 5
    rows = spark.range(20000).select(F.col("id").cast("string").alias("row_key"), F.lit(2).alias("code"))
    share = udf.arrow_randomize(rows, [0, 1, 2, 3], 0.4, 7).filter("y = 2").count() / 20000
    assert abs(share - 0.55) < 0.02


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.fixture(scope="module")
def release(spark):
    rows = ex.secret_rows(spark, "/root/testdata/sf0.01", "price50").cache()
    p = publish.SplitPublisher(1 / 13, 1 / 6)
    p.fit(rows)
    return rows, p, *p.publish(rows)


def test_split_release(release):
    rows, p, pub, plan = release
    assert len(p.plan.subs) == 9 and len(p.plan.blocks) == 17 and p.plan.theta == 14
    assert round(p.plan.bound / search.whole_plan(publish.collect_histogram(rows), 1 / 13, 1 / 6).bound, 3) == 0.886
    counts = {(r["sub_id"], r["code"]): r["count"] for r in p.transform(rows).groupBy("sub_id", "code").count().collect()}
    assert counts == {(s.sub_id, c): f for s in p.plan.subs for c, f in s.counts.items()}
    est = {r["code"]: r["est"] for r in estimate.reconstruct(pub, plan).collect()}
    assert abs(sum(est.values()) - rows.count()) < 1e-3
    assert pub.count() == rows.count() and "code" not in pub.columns
    assert "attained" not in sp.public_plan(plan).columns and "counts" not in sp.public_plan(plan).columns
    assert audit.posterior_audit(plan).agg(F.max("posterior")).first()[0] <= 1 / 6 + 1e-9


def test_estimates_are_within_their_spread(release):
    rows, p, pub, plan = release
    by_sub = p.transform(rows).groupBy("sub_id", "code").agg(F.count("*").alias("freq"))
    z = [r["z"] for r in measure.z_scores(pub, plan, by_sub, estimate.reconstruct(pub, plan)).collect()]
    assert max(map(abs, z)) < 4.5 and 0.5 < sum(x * x for x in z) / len(z) < 1.6


def test_split_beats_whole(spark):
    e = ex.errors(ex.secret_rows(spark, "/root/testdata/sf0.01", "price50"), ["l_returnflag", "l_linenumber"], 1 / 13, 6, 60000, methods=("split", "whole"))
    err = {(r["method"], r["selectivity"]): r["rel_err"] for r in e.collect()}
    assert all(err["split", s] < err["whole", s] for s in ex.SELECTIVITIES)


def test_coverage(spark, sf_dir):
    assert entry.queries()["bound_coverage"](spark, sf_dir).first()["covered"] > 0.95


def test_one_and_two_draws_have_one_law(spark):
    rows = spark.range(40000).select(F.col("id").cast("string").alias("row_key"), F.lit(1).alias("code"))
    for draws in (1, 2):
        share = publish.randomize_whole(rows, [0, 1, 2, 3], 0.4, "k", draws=draws).filter("y = 1").count() / 40000
        assert abs(share - (0.4 + 0.6 / 4)) < 4 * math.sqrt(0.25 / 40000)


def test_dense_and_listed_domains_agree(spark):
    rows = spark.range(3000).select(F.col("id").cast("string").alias("row_key"), (F.col("id") % 9).cast("int").alias("code"))
    dense = publish.randomize_whole(rows, list(range(9)), 0.3, "k")
    listed = rows.withColumn("y", publish.randomized(F.col("code"), F.lit(0.3), F.array(*map(F.lit, range(9))), "k", F.col("row_key"))).drop("code")
    assert dense.schema["y"].dataType == listed.schema["y"].dataType and dense.exceptAll(listed).count() == 0
    gaps = publish.randomize_whole(rows.filter("code in (0, 2, 8)"), [0, 2, 8], 0.0, "k")
    assert {r["y"] for r in gaps.select("y").distinct().collect()} == {0, 2, 8}


def test_plan_too_large_to_broadcast(spark, release, monkeypatch):
    monkeypatch.setattr(sp, "MAX_PLAN_VALUES", 10)
    with pytest.raises(ValueError, match="stratum"):
        sp.plan_table(spark, release[1].plan)


def test_buckets(spark):
    rows = ex.secret_rows(spark, "/root/testdata/sf0.01", "price50")
    public, counts = bucketize.bucketize(rows, 6, "k")
    assert public.count() == rows.count()
    worst = counts.groupBy("bucket").agg(F.max("cnt").alias("top"), F.sum("cnt").alias("n")).filter("top * 6 > n").count()
    assert worst == 0
    skewed = ex.secret_rows(spark, "/root/testdata/sf0.01", "value14")
    with pytest.raises(ValueError):
        bucketize.bucketize(skewed, 6, "k")
    assert bucketize.is_eligible(bucketize.suppress(skewed, 6, "k"), 6).first()["eligible"]
    buckets = bucketize.greedy_buckets([1] * 4 + [2] * 3 + [3] * 3 + [4] * 2, 3)
    assert all(len(set(b)) == len(b) >= 3 for b in buckets)


def test_roll_up_keeps_counts_and_nulls(spark):
    rows = spark.createDataFrame([(0, 5), (1, 5), (3, 5), (7, 6), (None, 5)], "x int, code int")
    got = {(r["x"], r["code"]): r["est"] for r in bucketize.rolled_up_estimates(rows, ["x"], {"x": 4}).collect()}
    assert got == {(k, 5): 0.75 for k in range(4)} | {(k, 6): 0.25 for k in range(4, 8)} | {(None, 5): 1.0}
    groups = {r["x"]: (r["n"], r["top"], r["eligible"]) for r in bucketize.rolled_up_groups(rows, ["x"], {"x": 8}, 2).collect()}
    assert groups == {0: (4, 3, False), None: (1, 1, False)}
    assert not bucketize.rolled_up_groups(rows.filter("false"), ["x"], {"x": 8}, 2).count()


def test_bernoulli_is_audited(spark):
    rows = ex.secret_rows(spark, "/root/testdata/sf0.01", "price50")
    p = publish.SplitPublisher(1 / 13, 1 / 6, method="bernoulli")
    p.fit(rows)
    pub, plan = p.publish(rows)
    assert pub.count() == rows.count()
    with pytest.raises(ValueError):
        publish.reaudit(plan, 0.01)


def test_plans_and_tables_round_trip(spark, release, tmp_path, sf_dir):
    _, p, pub, plan = release
    sp.save_plan(plan, str(tmp_path / "plan"))
    back = sp.sub_tables(sp.load_plan(spark, str(tmp_path / "plan")))
    assert [(s.counts, s.amp) for s in back] == [(s.counts, s.amp) for s in p.plan.subs]
    sp.export_public_plan(plan, str(tmp_path / "public"))
    assert "counts" not in spark.read.json(str(tmp_path / "public")).columns
    sp.write_published(pub.limit(500), str(tmp_path / "rows"))
    assert spark.read.parquet(str(tmp_path / "rows")).count() == 500
    sp.register(pub, plan)
    assert spark.sql("SELECT count(*) FROM released_rows JOIN released_plan USING (sub_id)").first()[0] == 60000
    load(spark, sf_dir, "events", "event_id", "value").write.csv(str(tmp_path / "csv"), header=True)
    assert read_any(spark, str(tmp_path / "csv"), "csv", "event_id long, value double", header="true").count() == 1000
    validate(load(spark, sf_dir, "events"), SPECS["value50"])


def test_null_policy(spark):
    rows = spark.createDataFrame([(1,), (None,)], "code int")
    assert {r["code"] for r in with_null_policy(rows, "category").collect()} == {1, -1}
    with pytest.raises(Exception, match="null secret"):
        with_null_policy(rows).collect()


def test_native_and_arrow_keep_agree(spark):
    from spark_perturb.functions.udf import keep_udf

    g = spark.createDataFrame([(m, 5.0) for m in (2, 50, 15000)], "m int, amp double")
    assert all(r[0] == r[1] for r in g.select(keep_udf("m", "amp"), params.solve_keep(F.col("m"), F.col("amp"))).collect())


def test_ablations_are_whole(spark, sf_dir, monkeypatch):
    variants = {"full", "whole", "unordered", "unreversed", "unmerged", "equal_runs", "random_rows", "exhaustive_cut", "exhaustive_partition"}
    got = {r["variant"]: r for r in entry.queries()["ablation_bounds"](spark, sf_dir).collect()}
    assert set(got) == variants
    hist = {c: f for c, f in enumerate((300, 290, 280, 100, 90, 80, 20, 20, 20))}
    rows = spark.createDataFrame([(f"{c}-{k}", c) for c, f in hist.items() for k in range(f)], "row_key string, code int")
    monkeypatch.setattr(ex, "secret_rows", lambda *_: rows)
    full = search.plan_split(hist, 0.3, 0.5)
    assert len(full.blocks) <= 8 and len(full.subs) > 1
    got = {r["variant"]: r for r in ex.ablation_bounds(spark, sf_dir, "any", 0.3, 2).collect()}
    assert set(got) == variants and got["exhaustive_cut"]["bound"] == pytest.approx(full.bound)
    assert got["exhaustive_partition"]["bound"] < got["exhaustive_cut"]["bound"]
    assert got["random_rows"]["bound"] is None or got["random_rows"]["bound"] > got["exhaustive_partition"]["bound"]


def test_releases_of_all_levels_rank_the_rows_once(spark, monkeypatch):
    """A row's rank is the same in every release of one key; each release that ranked all rows again ran out of time."""
    calls = []

    def counted(rows, key, *args):
        calls.append(key)
        return own(rows, key, *args)

    own = publish.ranked
    for module in (publish, bucketize, ex):
        monkeypatch.setattr(module, "ranked", counted, raising=False)
    rows = ex.secret_rows(spark, "/root/testdata/sf0.01", "price50").cache()
    cols = ["l_returnflag", "l_linenumber"]
    for plant in (None, 0.75):
        calls.clear()
        e = ex.error_by_level(spark, "/root/testdata/sf0.01", "price50", ex.BALANCED, plant, levels=(6, 3)).count()
        assert e and len(calls) == 1
    pairs = ex.scored(rows, cols, 1 / 13, 6)
    public, counts = bucketize.bucketize(rows, 6, "release-1")
    p = publish.SplitPublisher(1 / 13, 1 / 6)
    p.fit(rows)
    single = {"buckets": bucketize.bucket_cube(public, counts, cols), "split": estimate.estimate_cube(*p.publish(rows), cols)}
    for m, est in single.items():
        want = measure.paired(measure.query_pool(rows, cols), est, cols)
        both = pairs[m].alias("a").join(want.alias("b"), [F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in ("gid", *cols, "code")])
        got = both.agg(F.count("*").alias("n"), F.max(F.abs(F.col("a.est") - F.col("b.est"))).alias("far"), F.max(F.abs(F.col("a.act") - F.col("b.act"))).alias("act")).first()
        assert got["n"] == want.count() == pairs[m].count() and got["far"] < 1e-6 and got["act"] == 0


def test_runs_of_ranks_move_cut_buckets_alone(spark, monkeypatch):
    """The same runs as by ranking all rows, gaps between them too; on 36 million rows sorting all took most of the time."""
    rows = ex.secret_rows(spark, "/root/testdata/sf0.01", "price50", 0.75).cache()
    hist = publish.collect_histogram(rows)
    runs = [r for c, f in hist.items() for r in ((c, 0, f // 3), (c, f // 3, f // 2), (c, f // 2 + 2, f))]
    q = spark.createDataFrame([(*r, k) for k, r in enumerate(runs)], "q_code int, lo long, hi long, run int")
    sorted_rows, own = [], publish.ranked

    def counted(*args):
        sorted_rows.append(own(*args).count())
        return own(*args)

    for method, buckets in (("bucketed", 64), ("bucketed", 1 << 20), ("rank", 64)):
        full = own(rows, "release-1", method, buckets)
        want = full.join(q, (F.col("code") == F.col("q_code")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))).select(*rows.columns, "run")
        with monkeypatch.context() as m:
            m.setattr(publish, "ranked", counted)
            got = publish.run_of_ranks(rows, runs, "release-1", method, buckets).select(*rows.columns, "run")
        if buckets == 64:  # some rows have the same key
            assert got.groupBy("row_key", "code", "run").count().exceptAll(want.groupBy("row_key", "code", "run").count()).count() == 0
        assert got.count() == want.count() == sum(hi - lo for _, lo, hi in runs)
    assert sorted_rows[0] < 0.1 * sum(hist.values()) == 0.1 * sorted_rows[1]


def test_draws_are_made_once_a_row(spark, sf_dir):
    """Not again for each part that a row goes to; and cells are cached in few partitions."""
    rows = ex.secret_rows(spark, sf_dir, "price50")
    hist = publish.collect_histogram(rows)
    cells = ex.released(rows, ["l_returnflag"], 1 / 13, (6, 3), ex.METHODS, "release-1", "bucketed", hist)[0]
    plan = cells._jdf.queryExecution().analyzed().toString()
    assert cells.rdd.getNumPartitions() <= spark.sparkContext.defaultParallelism
    above = spark._jsparkSession.sessionState().optimizer().execute(cells._jdf.queryExecution().analyzed()).toString().split("Generate explode(parts")[0]
    assert "md5" in plan and "md5" not in above


def test_releases_of_another_snapshot_are_refused(spark, sf_dir):
    rows = ex.secret_rows(spark, sf_dir, "price50")
    hist = publish.collect_histogram(rows)
    with pytest.raises(publish.SnapshotError):
        ex.scored(rows.filter("l_linenumber > 1"), ["l_returnflag"], 1 / 13, 6, hist=hist)


GIVEN = "w01_keep_table udf_keep keep_by_domain amp_grid assign_exact bucketize error_bound_grid merge_plan merge_segment_costs min_rows_grid tail_bound_grid udtf_blocks".split()


@pytest.mark.parametrize("name", GIVEN)
def test_given_tables_are_read(spark, duck, sf_dir, name):
    """The same as SQL; and an error without the table, so that nothing is made up."""
    assert rows_of(entry.queries()[name](spark, sf_dir).toPandas()) == rows_of(duck.sql(entry.oracle_sql()[name]).df())
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        entry.queries()[name](spark, "/root/nowhere").count()
