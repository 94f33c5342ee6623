"""The experiments, on stand-in tables: error against the target and the size, parameters, scatter, run time."""

from __future__ import annotations

import math
import time
from functools import reduce
from itertools import pairwise

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spark_perturb.functions.digest import uniform
from spark_perturb.operators import bucketize, estimate, measure
from spark_perturb.operators.publish import SnapshotError, SplitPublisher, collect_histogram, run_of_ranks, small
from spark_perturb.plans.search import SplitPlan, exhaustive_cut, exhaustive_partition, plan_split, split_bound, suppression_cap, whole_plan
from spark_perturb.sources.plans import plan_table
from spark_perturb.sources.specs import SPECS, load, planted

#: Targets of the balanced and the skewed experiments, confidence, selectivities.
BALANCED = {"prior_cap": 1 / 13, "levels": (6, 5, 4, 3)}
SKEWED = {"prior_cap": 1 / 30, "levels": (10, 8, 6, 4)}
DELTA = 0.05
SELECTIVITIES = (0.001, 0.005, 0.01)
SAMPLES = (0.2, 0.4, 0.6, 0.8, 1.0)
METHODS = ("split", "whole", "buckets")


def sample(rows: DataFrame, share: float, key: str = "sample") -> DataFrame:
    """The rows whose digest is below ``share``: the same on every run, nested as the share grows."""
    return rows if share >= 1 else rows.filter(uniform(key, "size", F.col("row_key")) < share)


def secret_rows(spark: SparkSession, sf_dir: str, spec: str, plant: float | None = None) -> DataFrame:
    s = SPECS[spec]
    df = load(spark, sf_dir, s.table)
    return s.bind(df) if plant is None else planted(s, df, plant)


def merged_quotas(tables: list[list[tuple[int, int, int, int]]]) -> list[tuple[int, int, int, list[int]]]:
    """(code, lo, hi, parts): runs of a value's ranks that no release cuts, and the part each release puts them in, from
    (code, part, lo, hi) of each."""
    spans: dict[int, list[tuple[int, int, int]]] = {}
    for code, part, lo, hi in (q for t in tables for q in t if q[2] < q[3]):
        spans.setdefault(code, []).append((lo, hi, part))
    out = []
    for code, of in spans.items():
        cuts = sorted({x for lo, hi, _ in of for x in (lo, hi)})
        out += [(code, lo, hi, [part for a, b, part in of if a <= lo < b]) for lo, hi in pairwise(cuts)]
    return out


def released(rows: DataFrame, cols: list[str], prior_cap: float, levels: tuple[int, ...], methods: tuple[str, ...], key: str, allocation: str, hist: dict[int, int]) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(part, columns, y, cnt) of all releases, (part, level, method) and the plan rows of the randomized ones with their
    part as sub_id. Part 0 is the table itself.

    A row's rank and its two draws are the same in every release of one key. So the rows are ranked once, a row goes to
    its part of each release, and one aggregation sums all of them up to cells, which are kept. Buckets are summed up
    by their blocks; see ``bucketize.placed``. Rows that are not the histogram's snapshot: an error."""
    spark, n, top = rows.sparkSession, sum(hist.values()), max(hist.values(), default=0)
    everywhere, quotas, parts, params, plans, extra = [0], [], [], [], [], []
    for level in levels:
        for m in methods:
            at = len(parts) + 1
            if m == "buckets":
                if top * level > n:
                    kept, left = bucketize.suppress(rows, level, key, allocation, hist=hist), suppressed(hist, level)
                    placed = bucketize.placed(kept, level, key, allocation, left)
                    extra.append(placed.groupBy((F.col("block") + at).cast("int").alias("part"), *cols, F.col("code").alias("y")).agg(F.count("*").alias("cnt")))
                    found = range(len(bucketize.block_plan(left, level).blocks))
                else:
                    blocks = bucketize.block_plan(hist, level)
                    quotas.append([(c, at + b, lo, hi) for c, b, _, lo, hi in blocks.quotas()])
                    found = range(len(blocks.blocks))
            else:
                plan = plan_split(hist, prior_cap, 1 / level, DELTA) if m == "split" else whole_plan(hist, prior_cap, 1 / level, DELTA)
                if len(plan.subs) == 1:
                    everywhere.append(at)
                else:
                    quotas.append([(c, at + sub, lo, hi) for c, _, sub, lo, hi in plan.quotas()])
                found = range(len(plan.subs))
                params += [(at + s.sub_id, float(s.keep), s.domain) for s in plan.subs]
                plans.append(plan_table(spark, plan).withColumn("sub_id", F.col("sub_id") + at))
            parts += [(at + k, level, m) for k in found]
    runs = merged_quotas(quotas)
    dealt = run_of_ranks(rows, [r[:3] for r in runs], key, allocation) if runs else rows.withColumn("run", F.lit(0))
    random = {part for part, *_ in params}
    every = [everywhere + of for *_, of in runs] or [everywhere]
    drawn = small(spark.createDataFrame([(k, [-1 - k, *(p for p in to if p in random)]) for k, to in enumerate(every)], "run int, parts array<int>"), len(every))
    plain = small(spark.createDataFrame([(-1 - k, [p for p in to if p not in random]) for k, to in enumerate(every)], "run_part int, to array<int>"), len(every))
    draws = [uniform(key, salt, F.col("row_key")).alias(c) for c, salt in (("u", "coin"), ("v", "value"))]
    # an expression beside explode is found for each part; a projection of its own finds it once a row
    dealt = dealt.join(drawn, "run").select(*cols, "code", *draws, "parts").withColumn("part", F.explode("parts")).drop("parts")
    side = small(spark.createDataFrame(params, "p_part int, keep double, domain array<int>"), len(params))
    value = F.element_at("domain", F.least(F.floor(F.col("v") * F.size("domain")).cast("int"), F.size("domain") - 1) + 1)
    y = F.when(F.col("keep").isNull() | (F.col("u") < F.col("keep")), F.col("code")).otherwise(value)
    joined = dealt.join(side, F.col("part") == F.col("p_part"), "left").select("part", *cols, y.alias("y"))
    summed = joined.groupBy("part", *cols, "y").agg(F.count("*").alias("cnt"))
    spread = summed.join(plain, F.col("part") == F.col("run_part"), "left").withColumn("part", F.explode(F.coalesce("to", F.array("part"))))
    cells = reduce(DataFrame.unionByName, [spread.groupBy("part", *cols, "y").agg(F.sum("cnt").alias("cnt")), *extra])
    # what is cached keeps its partitions, and each shuffle from it opens a file for each pair of them and its own
    cells = cells.coalesce(spark.sparkContext.defaultParallelism).persist()
    counted = {r["y"]: r["cnt"] for r in cells.filter("part = 0").groupBy("y").agg(F.sum("cnt").alias("cnt")).collect()}
    if counted != {c: f for c, f in hist.items() if f}:
        raise SnapshotError(f"not the histogram's snapshot: {sum(counted.values())} rows, {n} planned")
    of = spark.createDataFrame(parts, "part int, level int, method string")
    return cells, of, reduce(DataFrame.unionByName, plans) if plans else plan_table(spark, SplitPlan([], [], [], [], set(), 0, 1, 0))


def suppressed(hist: dict[int, int], level: int) -> dict[int, int]:
    """The histogram that ``bucketize.suppress`` leaves."""
    cap = suppression_cap(hist, level)
    return {c: min(f, cap) for c, f in hist.items() if min(f, cap)}


def scored_levels(rows: DataFrame, cols: list[str], prior_cap: float, levels: tuple[int, ...], methods: tuple[str, ...] = METHODS, key: str = "release-1", max_dims: int = 2, hist: dict[int, int] | None = None, allocation: str = "bucketed") -> DataFrame:
    """(level, method, gid, columns, code, act, est) over the query pool of every release. ``allocation`` is how rows of
    a value are ranked, see ``publish.ranked``."""
    hist = collect_histogram(rows) if hist is None else hist
    cells, of, plan_rows = released(rows, cols, prior_cap, levels, methods, key, allocation, hist)
    keys = ["level", "method"]
    known = cells.join(F.broadcast(of), "part")
    drawn = known.filter("method != 'buckets'").withColumnRenamed("part", "sub_id")
    sets = estimate.spread_sets(drawn, cols, max_dims).groupBy(*keys, "gid", *cols, "sub_id", "y").agg(F.sum("cnt").alias("cnt"))
    est = estimate.estimate_cells(sets, plan_rows, [*keys, "gid", *cols])
    dealt = known.filter("method = 'buckets'").withColumnRenamed("part", "bucket")
    per = dealt.groupBy(*keys, "bucket", *cols).agg(F.sum("cnt").alias("rows"))
    counts = dealt.groupBy("bucket", F.col("y").alias("code")).agg(F.sum("cnt").alias("cnt"))
    est = est.unionByName(bucketize.spread_counts(per, counts, cols, max_dims, keys))
    own = cells.filter("part = 0").withColumnsRenamed({"y": "code", "cnt": "act"})
    pool = estimate.spread_sets(own, cols, max_dims).groupBy("gid", *cols, "code").agg(F.sum("act").alias("act"))
    asked = pool.crossJoin(F.broadcast(rows.sparkSession.createDataFrame([(k, m) for k in levels for m in methods], "level int, method string")))
    return measure.paired(asked, est, cols, keys)


def scored(rows: DataFrame, cols: list[str], prior_cap: float, level: int, methods: tuple[str, ...] = METHODS, **kw) -> dict[str, DataFrame]:
    """method -> (gid, columns, code, act, est) over the query pool, for a posterior cap of 1 / ``level``."""
    pairs = scored_levels(rows, cols, prior_cap, (level,), methods, **kw)
    return {m: pairs.filter(F.col("method") == m).drop("level", "method") for m in methods}


def errors(rows: DataFrame, cols: list[str], prior_cap: float, level: int, n: int, **kw) -> DataFrame:
    """(selectivity, queries, rel_err, method)."""
    pairs = scored_levels(rows, cols, prior_cap, (level,), **kw)
    return measure.relative_error(pairs, n, SELECTIVITIES, "method").select("selectivity", "queries", "rel_err", "method")


def error_by_level(spark: SparkSession, sf_dir: str, spec: str, setting: dict, plant: float | None = None, levels: tuple[int, ...] | None = None, **kw) -> DataFrame:
    """(selectivity, queries, rel_err, method, level): error against the target at fixed size. All levels' releases are
    made from one ranking of the rows."""
    rows = secret_rows(spark, sf_dir, spec, plant)
    cols = [c for c in rows.columns if c not in ("row_key", "code")]
    hist = collect_histogram(rows)
    pairs = scored_levels(rows, cols, setting["prior_cap"], levels or setting["levels"], hist=hist, **kw)
    return measure.relative_error(pairs, sum(hist.values()), SELECTIVITIES, "method", "level").select("selectivity", "queries", "rel_err", "method", "level")


def error_by_size(spark: SparkSession, sf_dir: str, spec: str, setting: dict, level: int, plant: float | None = None, shares: tuple[float, ...] = SAMPLES, **kw) -> DataFrame:
    """(rows, method, selectivity, queries, rel_err): error against the size at a fixed target."""
    whole = secret_rows(spark, sf_dir, spec, plant)
    cols = [c for c in whole.columns if c not in ("row_key", "code")]
    parts = []
    for share in shares:
        rows = sample(whole, share)
        hist = collect_histogram(rows)
        n = sum(hist.values())
        parts.append(errors(rows, cols, setting["prior_cap"], level, n, hist=hist, **kw).withColumn("rows", F.lit(n)))
    return reduce(DataFrame.unionByName, parts)


def scatter_points(spark: SparkSession, sf_dir: str, spec: str, prior_cap: float, level: int, selectivity: float = SELECTIVITIES[0]) -> DataFrame:
    """(method, gid, columns or null, code, act, est) of every query over the selectivity: the points of the scatter."""
    rows = secret_rows(spark, sf_dir, spec)
    cols = SPECS[spec].public_names
    hist = collect_histogram(rows)
    least = selectivity * sum(hist.values())
    parts = [p.filter(F.col("act") >= least).withColumn("method", F.lit(m)) for m, p in scored(rows, cols, prior_cap, level, hist=hist).items()]
    return reduce(DataFrame.unionByName, parts)


def keep_by_level(spark: SparkSession, sf_dir: str, spec: str, setting: dict) -> DataFrame:
    """(level, method, sub_tables, avg_m, avg_amp, avg_keep, weighted_keep)."""
    hist = collect_histogram(secret_rows(spark, sf_dir, spec))
    parts = []
    for level in setting["levels"]:
        for method, plan in (("split", plan_split(hist, setting["prior_cap"], 1 / level, DELTA)), ("whole", whole_plan(hist, setting["prior_cap"], 1 / level, DELTA))):
            parts.append(measure.plan_stats(plan_table(spark, plan)).withColumns({"level": F.lit(level), "method": F.lit(method)}))
    return reduce(DataFrame.unionByName, parts)


def stats_by_size(spark: SparkSession, sf_dir: str, spec: str, prior_cap: float, level: int, shares: tuple[float, ...] = SAMPLES) -> DataFrame:
    """(rows, blocks, sub_tables, avg_m, avg_amp, bound_ratio) of the split as the table grows."""
    whole = secret_rows(spark, sf_dir, spec)
    out = []
    for share in shares:
        hist = collect_histogram(sample(whole, share))
        p = plan_split(hist, prior_cap, 1 / level, DELTA)
        finite = [s.amp for s in p.subs if s.attained]
        k = len(p.subs)
        out.append((sum(hist.values()), len(p.blocks), k, sum(len(s.counts) for s in p.subs) / k, sum(finite) / len(finite), p.bound / whole_plan(hist, prior_cap, 1 / level, DELTA).bound))
    return spark.createDataFrame(out, "rows long, blocks int, sub_tables int, avg_m double, avg_amp double, bound_ratio double")


def ablation_bounds(spark: SparkSession, sf_dir: str, spec: str, prior_cap: float, level: int) -> DataFrame:
    """(variant, sub_tables, bound): what each phase is worth. Both are null where a variant has no feasible split, and
    for the exhaustive ones where the table has more blocks than they take (12 for cuts, 8 for set partitions)."""
    rows = secret_rows(spark, sf_dir, spec)
    hist, post_cap = collect_histogram(rows), 1 / level
    full = plan_split(hist, prior_cap, post_cap, DELTA)
    plans = {"full": (len(full.subs), full.bound)}
    changed = {"unordered": {"order": "none"}, "unreversed": {"order": "unreversed"}, "unmerged": {"merge": "none"}, "equal_runs": {"merge": f"equal:{len(full.subs)}"}}
    makers = {"whole": lambda: whole_plan(hist, prior_cap, post_cap, DELTA)} | {k: lambda kw=kw: plan_split(hist, prior_cap, post_cap, DELTA, **kw) for k, kw in changed.items()}
    for name, make in makers.items():
        try:
            plan = make()
            plans[name] = (len(plan.subs), plan.bound)
        except ValueError:
            plans[name] = None
    parts: dict[int, dict[int, int]] = {}
    for r in bucketize.random_split(rows, len(full.subs), "ablation").groupBy("sub_id", "code").count().collect():
        parts.setdefault(r["sub_id"], {})[r["code"]] = r["count"]
    plans["random_rows"] = (len(parts), split_bound(list(parts.values()), full.protected, post_cap, DELTA))
    plans["exhaustive_cut"] = exhaustive_cut(full.blocks, full.order, full.protected, post_cap, DELTA)
    plans["exhaustive_partition"] = exhaustive_partition(full.blocks, full.protected, post_cap, DELTA)
    out = [(k, *(p if p and math.isfinite(p[1]) else (None, None))) for k, p in plans.items()]
    return spark.createDataFrame(out, "variant string, sub_tables int, bound double")


def timed_publish(spark: SparkSession, sf_dir: str, spec: str, prior_cap: float, level: int, share: float = 1.0) -> dict[str, float]:
    """Seconds of each phase: fit, publish (allocation, randomization), whole-domain publish, pool of estimates."""
    rows = sample(secret_rows(spark, sf_dir, spec), share)
    cols = SPECS[spec].public_names
    out, p = {}, SplitPublisher(prior_cap, 1 / level, DELTA)

    def clock(name, work):
        t = time.perf_counter()
        got = work()
        out[name] = time.perf_counter() - t
        return got

    clock("fit", lambda: p.fit(rows))
    published, plan_rows = p.publish(rows)
    clock("publish", lambda: published.groupBy("sub_id").count().collect())
    clock("estimate", lambda: estimate.estimate_cube(published, plan_rows, cols).agg(F.sum("est")).collect())
    w = SplitPublisher(prior_cap, 1 / level, DELTA)
    w.fit_whole(rows)
    clock("whole", lambda: w.publish(rows)[0].groupBy("y").count().collect())
    clock("buckets", lambda: bucketize.bucketize(rows, level, "release-1")[1].agg(F.sum("cnt")).collect())
    return out


def timed_by_size(spark: SparkSession, sf_dir: str, spec: str, prior_cap: float, level: int, shares: tuple[float, ...] = SAMPLES) -> list[tuple[int, str, float]]:
    """(rows, method, seconds) of a release, from the rows to the last published one, by each method as the table grows;
    the whole-domain and the split releases with their fitting, the buckets with their histogram. Each size is cached
    first: a sample is a digest of every row of the whole table, which would be most of a small size's seconds."""
    whole, out = secret_rows(spark, sf_dir, spec), []

    def release(method: str, rows: DataFrame) -> None:
        p = SplitPublisher(prior_cap, 1 / level, DELTA)
        if method == "buckets":
            return bucketize.bucketize(rows, level, "release-1")[0].write.format("noop").mode("overwrite").save()
        p.fit(rows) if method == "split" else p.fit_whole(rows)
        p.publish(rows)[0].write.format("noop").mode("overwrite").save()

    for method in METHODS:  # compiles what all share
        release(method, sample(whole, shares[0]))
    for share in shares:
        rows = sample(whole, share).persist()
        n = rows.count()
        for method in METHODS:
            t = time.perf_counter()
            release(method, rows)
            out.append((n, method, time.perf_counter() - t))
        rows.unpersist()
    return out


def star_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its order and customer: public columns of three tables."""
    line = load(spark, sf_dir, "lineitem")
    o = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderpriority")
    c = load(spark, sf_dir, "customer", "c_custkey", "c_mktsegment", "c_nationkey")
    n = load(spark, sf_dir, "nation", "n_nationkey", "n_name")
    return line.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey"))

