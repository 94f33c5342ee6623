"""From rows to a published table: histogram, allocation of rows to sub-tables, randomization."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spark_perturb.functions import params
from spark_perturb.functions.digest import bucket, uniform
from spark_perturb.plans.search import SplitPlan, plan_split, whole_plan
from spark_perturb.sources.plans import local_plan, plan_table, quota_table

#: Rows of a plan, or entries of a dictionary, up to which it is broadcast; a larger one is joined by exchange.
BROADCAST_ROWS = 500_000


def small(df: DataFrame, rows: int) -> DataFrame:
    """``df`` marked for broadcast if its known size allows it."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def histogram(rows: DataFrame) -> DataFrame:
    """(code, freq): one partial sum per task and value."""
    return rows.groupBy("code").agg(F.count("*").alias("freq"))


def collect_histogram(rows: DataFrame, max_values: int = 1_000_000) -> dict[int, int]:
    """The histogram on the driver, after a check of the number of values."""
    got = histogram(rows).limit(max_values + 1).collect()
    if len(got) > max_values:
        raise ValueError(f"over {max_values} distinct values: fit a plan per stratum of the domain instead")
    return {r["code"]: r["freq"] for r in got}


def dictionary(df: DataFrame, *columns: str) -> DataFrame:
    """Distinct values of one or more columns with dense codes in order of value: for secrets of any type, and for
    compound ones over the combinations that occur. The ranking runs over values, not rows, in one task: some ten
    million values are its bound; a plan for a larger domain is fitted per stratum anyway."""
    values = df.select(*columns).distinct()
    return values.withColumn("code", (F.row_number().over(Window.orderBy(*columns)) - 1).cast("int"))


def compound_domain(df: DataFrame, columns: list[str], domain: str = "observed") -> DataFrame:
    """The compound secret's dictionary over the observed combinations or the whole cross product."""
    if domain == "observed":
        return dictionary(df, *columns)
    if domain != "cross":
        raise ValueError(f"unknown domain {domain}")
    out = df.select(columns[0]).distinct()
    for c in columns[1:]:
        out = out.crossJoin(df.select(c).distinct())
    return dictionary(out, *columns)


# ---- allocation -----------------------------------------------------------------------------------------------------


def ranked(rows: DataFrame, key: str, method: str = "bucketed", buckets: int = 1024, offsets: DataFrame | None = None) -> DataFrame:
    """``rows`` with ``rank``: each row's place among the rows of its value, in an order drawn from the key.

    ``rank`` sorts a value's rows in one window, exact and the same on any engine; a value with a large share of the
    rows is then one task. ``bucketed`` deals a value's rows to buckets by a hash, adds up bucket counts and ranks
    inside each bucket, so a task holds rows / buckets of a value; one exchange of the rows either way. ``offsets``,
    (code, bucket, before) of some buckets from counts that are known, gives the ranks of the rows in those alone and
    moves no others."""
    if method == "rank":
        w = Window.partitionBy("code").orderBy(uniform(key, "place", F.col("row_key")), "row_key")
        return rows.withColumn("rank", F.row_number().over(w) - 1)
    if method != "bucketed":
        raise ValueError(f"unknown method {method}")
    dealt = dealt_out(rows, key, buckets)
    w = Window.partitionBy("code", "bucket").orderBy(uniform(key, "place", F.col("row_key"), "xxhash"), "row_key")
    inside = F.row_number().over(w) - 1
    if offsets is not None:
        placed = dealt.join(F.broadcast(offsets), ["code", "bucket"]).withColumn("inside", inside)
    else:
        counts = dealt.groupBy("code", "bucket").count()
        before = F.coalesce(F.sum("count").over(Window.partitionBy("code").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        placed = dealt.withColumn("inside", inside).join(counts.select("code", "bucket", before.alias("before")), ["code", "bucket"])
    return placed.withColumn("rank", F.col("inside") + F.col("before")).drop("bucket", "inside", "before")


def dealt_out(rows: DataFrame, key: str, buckets: int) -> DataFrame:
    """``rows`` with the ``bucket`` that a hash deals each to."""
    return rows.withColumn("bucket", bucket(f"{key}|bucket", F.col("row_key"), buckets))


def run_of_ranks(rows: DataFrame, runs: list[tuple[int, int, int]], key: str, method: str = "bucketed", buckets: int = 1024) -> DataFrame:
    """``rows`` with ``run``: the number of the (code, lo, hi) that holds the row's rank, lo <= rank < hi, as
    :func:`ranked` has it. Runs of a value do not overlap; rows in none are left out.

    A bucket's rows have consecutive ranks. So where no run ends inside a bucket its rows need no ranking and stay where
    they are; only the buckets that are cut, no more than there are ends, are moved and sorted. The driver holds a count
    for each value and bucket; with more of those than are broadcast all rows are ranked."""
    spark = rows.sparkSession
    of: dict[int, list[tuple[int, int, int]]] = {}
    for k, (code, lo, hi) in enumerate(runs):
        of.setdefault(code, []).append((lo, hi, k))
    q = small(spark.createDataFrame([(c, lo, hi, k) for k, (c, lo, hi) in enumerate(runs)], "q_code int, lo long, hi long, run int"), len(runs))
    held = (F.col("code") == F.col("q_code")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))
    if method != "bucketed" or len(of) * buckets > BROADCAST_ROWS:
        return ranked(rows, key, method, buckets).join(q, held).drop("q_code", "lo", "hi", "rank")
    dealt = dealt_out(rows, key, buckets)
    counts: dict[int, list[tuple[int, int]]] = {}
    for r in dealt.filter(F.col("code").isin(list(of))).groupBy("code", "bucket").count().collect():
        counts.setdefault(r["code"], []).append((r["bucket"], r["count"]))
    whole, cut = [], []
    for code, found in counts.items():
        spans, at, before = sorted(of[code]), 0, 0
        for b, n in sorted(found):
            while at < len(spans) and spans[at][1] <= before:
                at += 1
            if at < len(spans) and spans[at][0] < before + n:
                lo, hi, k = spans[at]
                if lo <= before and before + n <= hi:
                    whole.append((code, b, k))
                else:
                    cut.append((code, b, before))
            before += n
    kept = dealt.join(F.broadcast(spark.createDataFrame(whole, "code int, bucket int, run int")), ["code", "bucket"]).drop("bucket")
    if not cut:
        return kept
    moved = ranked(rows, key, method, buckets, spark.createDataFrame(cut, "code int, bucket int, before long"))
    return kept.unionByName(moved.join(q, held).select(kept.columns))


def assign_rows(rows: DataFrame, plan: SplitPlan, key: str, method: str = "bucketed", buckets: int = 1024) -> DataFrame:
    """``rows`` with ``sub_id``. ``rank`` and ``bucketed`` meet the plan's counts exactly; ``bernoulli`` draws each row's
    sub-table with the quotas' probabilities, without an exchange; see :func:`reaudit` for what must follow. Rows must
    be the plan's snapshot: :func:`check_snapshot` tells, and ``SplitPublisher`` asks it."""
    spark = rows.sparkSession
    if len(plan.subs) == 1:
        return rows.withColumn("sub_id", F.lit(0))
    if method == "bernoulli":
        return bernoulli_assign(rows, plan, key)
    quota = plan.quotas()
    q = small(quota_table(spark, plan).withColumnRenamed("code", "q_code").drop("block"), len(quota))
    r = ranked(rows, key, method, buckets)
    return r.join(q, (F.col("code") == F.col("q_code")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))).drop("q_code", "lo", "hi", "rank")


def bernoulli_assign(rows: DataFrame, plan: SplitPlan, key: str) -> DataFrame:
    """A draw per row among the sub-tables that hold its value."""
    shares: dict[int, list[tuple[float, int]]] = {}
    for s in plan.subs:
        for c, f in s.counts.items():
            shares.setdefault(c, []).append((f, s.sub_id))
    table = []
    for c, parts in shares.items():
        total, at = sum(f for f, _ in parts), 0.0
        for k, (f, sub) in enumerate(parts):
            lo, at = at, at + f / total
            table.append((c, sub, lo, 2.0 if k == len(parts) - 1 else at))
    steps = small(rows.sparkSession.createDataFrame(table, "q_code int, sub_id int, lo double, hi double"), len(table))
    u = uniform(key, "draw", F.col("row_key"))
    return rows.withColumn("__u", u).join(steps, (F.col("code") == F.col("q_code")) & (F.col("__u") >= F.col("lo")) & (F.col("__u") < F.col("hi"))).drop("__u", "q_code", "lo", "hi")


def recounted_plan(assigned: DataFrame, protected: DataFrame, post_cap: float) -> DataFrame:
    """A plan's rows from assigned rows alone: counts, attained cap, ratio, keep and swap per sub-table.

    ``protected`` is (code). Serves any allocation: by rule, by draw, or read back. Both sides of the join hold a row
    for each value at most and no hint is given. The result is a local table, checked as ``plan_table`` checks its
    own, so what uses it may broadcast it. A sub-table over the posterior cap, which :func:`reaudit` refuses, keeps
    nothing."""
    counts = assigned.groupBy("sub_id", "code").agg(F.count("*").alias("cnt"))
    marked = counts.join(protected.select(F.col("code").alias("p_code")), F.col("code") == F.col("p_code"), "left")
    subs = marked.groupBy("sub_id").agg(
        F.sum("cnt").alias("n"),
        F.count("*").cast("int").alias("m"),
        F.max(F.when(F.col("p_code").isNotNull(), F.col("cnt"))).alias("top"),
        F.array_sort(F.collect_list("code")).alias("domain"),
    )
    attained = F.coalesce(F.col("top"), F.lit(0)) / F.col("n")
    amp = F.when(F.col("top").isNotNull(), params.max_amp(F.col("attained"), F.lit(post_cap)))
    subs = subs.withColumn("attained", attained).withColumn("amp", amp)
    found = subs.select(
        "sub_id", "n", "m", "attained", "amp",
        F.when(F.col("amp").isNull(), 1.0).when(F.col("amp") <= 1, 0.0).otherwise(params.solve_keep(F.col("m"), F.col("amp"))).alias("keep"),
        F.when(F.col("amp").isNull(), 0.0).when(F.col("amp") <= 1, 1 / F.col("m")).otherwise(params.solve_swap(F.col("m"), F.col("amp"))).alias("swap"),
        "domain",
    )
    return local_plan(found)


def protected_table(rows: DataFrame, prior_cap: float) -> DataFrame:
    """(code) of the values whose share of all rows is at most ``prior_cap``; the total is one broadcast row."""
    h = histogram(rows)
    total = h.agg(F.sum("freq").alias("__total"))
    return h.crossJoin(F.broadcast(total)).filter(F.col("freq") / F.col("__total") <= prior_cap + 1e-12).select("code")


def acts_as(plan_rows: DataFrame, post_cap: float) -> DataFrame:
    """Whether each sub-table's own target gives the table's: its attained cap is below the posterior cap."""
    return plan_rows.select("sub_id", "attained", (F.col("attained") < post_cap).alias("acts_as"))


class SnapshotError(ValueError):
    """The rows to be published are not those that the plan was fitted on."""


def check_snapshot(rows: DataFrame, plan: SplitPlan) -> None:
    """Raises unless every value has as many rows as the plan counts: a missing or a further row would be dropped or
    break the quotas, and a value that the plan has not seen, published as itself, could only be genuine. One narrow
    aggregation; rows are summed up by value before the comparison."""
    counted: dict[int, int] = {}
    for s in plan.subs:
        for c, f in s.counts.items():
            counted[c] = counted.get(c, 0) + f
    known = small(rows.sparkSession.createDataFrame(sorted(counted.items()), "k_code int, k_freq long"), len(counted))
    both = histogram(rows).join(known, F.col("code") == F.col("k_code"), "full")
    bad = both.filter(~F.col("freq").eqNullSafe(F.col("k_freq"))).agg(F.count("*").alias("values"), F.count_if(F.col("k_code").isNull()).alias("unseen"), F.sum("freq").alias("rows"), F.sum("k_freq").alias("planned")).first()
    if bad["values"]:
        raise SnapshotError(f"not the snapshot that the plan was fitted on: {bad['values']} values differ ({bad['unseen']} of them unseen; {bad['rows']} rows, {bad['planned']} planned)")


def reaudit(plan_rows: DataFrame, post_cap: float) -> None:
    """Raises unless every sub-table passes; needed before publishing whenever an allocation is not exact."""
    bad = acts_as(plan_rows, post_cap).filter("not acts_as").limit(5).collect()
    if bad:
        raise ValueError(f"sub-tables over the posterior cap: {[(r['sub_id'], r['attained']) for r in bad]}")


# ---- randomization --------------------------------------------------------------------------------------------------


def randomized(code: Column, keep: Column, domain: Column | range, key: str, row_key: Column, rng: str = "md5", draws: int = 2) -> Column:
    """The published value: ``code`` with probability ``keep``, else a uniform value of ``domain``, possibly the same.

    A domain of consecutive values is a range and needs no array. With one draw, the part of it above ``keep`` is stretched over the domain: the same law from one digest."""
    u = uniform(key, "coin", row_key, rng)
    v = uniform(key, "value", row_key, rng) if draws == 2 else (u - keep) / (1 - keep)
    m = F.lit(len(domain)) if isinstance(domain, range) else F.size(domain)
    at = F.least(F.floor(v * m).cast("int"), m - 1)
    return F.when(u < keep, code).otherwise(at + domain.start if isinstance(domain, range) else F.element_at(domain, at + 1))


def randomize_whole(rows: DataFrame, domain: list[int], keep: float, key: str, rng: str = "md5", draws: int = 2) -> DataFrame:
    """``rows`` without the secret, with ``y``: randomized over the whole domain. A projection; nothing moves. A value
    outside the domain fails the job: published as itself it could only be genuine."""
    dense = bool(domain) and domain == list(range(domain[0], domain[0] + len(domain)))
    values = range(domain[0], domain[-1] + 1) if dense else F.array(*map(F.lit, domain))
    inside = F.col("code").between(domain[0], domain[-1]) if dense else F.array_contains(values, F.col("code")) if domain else F.lit(False)
    code = F.when(inside, F.col("code")).otherwise(F.raise_error(F.lit("a secret value outside the domain")).cast("int"))
    if keep >= 1:
        return rows.withColumn("y", code).drop("code")
    y = randomized(F.col("code"), F.lit(float(keep)), values, key, F.col("row_key"), rng, draws)
    return rows.withColumn("y", F.when(inside, y).otherwise(code)).drop("code")


def randomize_split(assigned: DataFrame, plan_rows: DataFrame, key: str, rng: str = "md5") -> DataFrame:
    """``assigned`` without the secret, with ``y``: randomized inside each row's sub-table over its own domain. The plan
    is a row per sub-table, of a size checked when it was made, and is broadcast; the rest is a projection in the stage
    of the allocation."""
    side = F.broadcast(plan_rows.select(F.col("sub_id").alias("p_sub"), "keep", "domain"))
    joined = assigned.join(side, F.col("sub_id") == F.col("p_sub"))
    return joined.withColumn("y", randomized(F.col("code"), F.col("keep"), F.col("domain"), key, F.col("row_key"), rng)).drop("code", "keep", "domain", "p_sub")


@dataclass
class SplitPublisher:
    """fit: one narrow aggregation and the plan on the driver. publish: one exchange of the rows, one broadcast.

    The input must be the same snapshot in both; ``publish`` and ``transform`` raise :class:`SnapshotError` where a
    value's count is not the plan's, before any row is published."""

    prior_cap: float
    post_cap: float
    delta: float = 0.05
    order: str = "banded"
    merge: str = "best"
    key: str = "release-1"
    method: str = "bucketed"
    rng: str = "md5"

    def fit(self, rows: DataFrame) -> SplitPlan:
        """The plan for the rows' histogram."""
        self.plan = plan_split(collect_histogram(rows), self.prior_cap, self.post_cap, self.delta, self.order, self.merge)
        return self.plan

    def fit_whole(self, rows: DataFrame, prior_mode: str = "attained") -> SplitPlan:
        """The plan of one sub-table, without a split."""
        self.plan = whole_plan(collect_histogram(rows), self.prior_cap, self.post_cap, self.delta, prior_mode)
        return self.plan

    def transform(self, rows: DataFrame) -> DataFrame:
        """The rows with their sub-tables; of another snapshot than the plan's: an error."""
        check_snapshot(rows, self.plan)
        return assign_rows(rows, self.plan, self.key, self.method)

    def publish(self, rows: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(published rows with sub_id and y, private plan rows)."""
        spark = rows.sparkSession
        table = plan_table(spark, self.plan)
        if len(self.plan.subs) == 1:
            s = self.plan.subs[0]
            check_snapshot(rows, self.plan)
            return randomize_whole(rows, s.domain, s.keep, self.key, self.rng).withColumn("sub_id", F.lit(0)), table
        assigned = self.transform(rows)
        if self.method == "bernoulli":
            assigned = assigned.checkpoint() if spark.sparkContext.getConf().get("spark.checkpoint.dir") else assigned
            protected = spark.createDataFrame([(c,) for c in sorted(self.plan.protected)], "code int")
            table = recounted_plan(assigned, protected, self.post_cap)
            reaudit(table, self.post_cap)
        return randomize_split(assigned, table, self.key, self.rng), table
