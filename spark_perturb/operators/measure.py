"""Accuracy and cost measures of publications."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spark_perturb.functions import params
from spark_perturb.operators.estimate import spread_sets


def query_pool(rows: DataFrame, cols: list[str], max_dims: int = 2) -> DataFrame:
    """(gid, columns or null, code, act): all count queries over up to ``max_dims`` public columns that have an answer.
    The rows are aggregated once; the subsets run over the cells."""
    cells = rows.groupBy(*cols, "code").agg(F.count("*").alias("act"))
    return spread_sets(cells, cols, max_dims).groupBy("gid", *cols, "code").agg(F.sum("act").alias("act"))


def paired(pool: DataFrame, estimates: DataFrame, cols: list[str], keys: list[str] | None = None) -> DataFrame:
    """``pool`` with ``est``; 0 where a method publishes nothing for a cell. ``keys`` are further columns of both."""
    keys = keys or []
    e = estimates.select(*keys, "gid", *cols, "code", "est")
    cond = (F.col("a.gid") == F.col("e.gid")) & (F.col("a.code") == F.col("e.code"))
    for k in keys:
        cond = cond & (F.col(f"a.{k}") == F.col(f"e.{k}"))
    for c in cols:
        cond = cond & F.col(f"a.{c}").eqNullSafe(F.col(f"e.{c}"))
    return pool.alias("a").join(e.alias("e"), cond, "left").select("a.*", F.coalesce("e.est", F.lit(0.0)).alias("est"))


def relative_error(pairs: DataFrame, n_rows: int, selectivities: tuple[float, ...] = (0.001, 0.005, 0.01), *by: str) -> DataFrame:
    """(by, selectivity, queries, rel_err): the mean of |act - est| / act over queries whose answer is at least so large
    a share of the rows."""
    err = F.abs(F.col("act") - F.col("est")) / F.col("act")
    levels = F.explode(F.array(*map(F.lit, selectivities))).alias("selectivity")
    passing = pairs.withColumn("err", err).select(*by, "act", "err", levels).filter(F.col("act") >= F.col("selectivity") * n_rows)
    return passing.groupBy(*by, "selectivity").agg(F.count("*").alias("queries"), F.avg("err").alias("rel_err"))


def scatter(pairs: DataFrame, n_rows: int, selectivity: float = 0.001) -> DataFrame:
    """One row: queries, root mean square error, correlation, shares within 10 and 50 per cent of the truth."""
    p = pairs.filter(F.col("act") >= selectivity * n_rows).withColumn("err", F.abs(F.col("act") - F.col("est")) / F.col("act"))
    return p.agg(
        F.count("*").alias("queries"),
        F.sqrt(F.avg((F.col("act") - F.col("est")) ** 2)).alias("rmse"),
        F.corr("act", "est").alias("corr"),
        F.avg(F.when(F.col("err") <= 0.1, 1.0).otherwise(0.0)).alias("within10"),
        F.avg(F.when(F.col("err") <= 0.5, 1.0).otherwise(0.0)).alias("within50"),
    )


def reconstruction_error(hist: DataFrame, estimates: DataFrame) -> DataFrame:
    """(code, freq, est, rel_err) of every value of the original."""
    e = estimates.select(F.col("code").alias("e_code"), "est")
    j = hist.join(e, F.col("code") == F.col("e_code"), "left").drop("e_code").withColumn("est", F.coalesce("est", F.lit(0.0)))
    return j.withColumn("rel_err", F.abs(F.col("freq") - F.col("est")) / F.col("freq"))


def split_error_bound(plan_rows: DataFrame, delta: float = 0.05) -> DataFrame:
    """One row: the size-weighted bound."""
    eps = F.when(F.col("amp").isNull(), params.confidence_factor(delta) / F.sqrt("n")).otherwise(params.error_bound(F.col("n"), F.col("m"), F.col("amp"), delta))
    return plan_rows.agg((F.sum(F.col("n") * eps) / F.sum("n")).alias("bound"))


def plan_stats(plan_rows: DataFrame) -> DataFrame:
    """One row: sub-tables, means of domain size, ratio and keep, plain and by size."""
    return plan_rows.agg(
        F.count("*").alias("sub_tables"), F.avg("m").alias("avg_m"), F.avg("amp").alias("avg_amp"), F.avg("keep").alias("avg_keep"), (F.sum(F.col("n") * F.col("keep")) / F.sum("n")).alias("weighted_keep")
    )


def z_scores(published: DataFrame, plan_rows: DataFrame, hist_by_sub: DataFrame, estimates_by_sub: DataFrame) -> DataFrame:
    """(code, z): the whole table's error in standard deviations of the estimator."""
    var = params.estimate_variance(F.col("freq"), F.col("n"), F.col("m"), F.col("amp"))
    j = hist_by_sub.join(plan_rows.select("sub_id", "n", "m", "amp"), "sub_id")
    truth = j.groupBy("code").agg(F.sum("freq").alias("freq"), F.sum(var).alias("var"))
    return truth.join(estimates_by_sub, "code").select("code", ((F.col("est") - F.col("freq")) / F.sqrt("var")).alias("z"))


def summarize(errors: DataFrame, col: str = "rel_err") -> DataFrame:
    return errors.agg(F.count("*").alias("n"), F.avg(col).alias("mean"), F.stddev_samp(col).alias("sd"), F.expr(f"percentile({col}, 0.5)").alias("median"), F.max(col).alias("worst"))


def worst(errors: DataFrame, k: int, *ties: str) -> DataFrame:
    """The k largest errors, ties by the given columns."""
    return errors.orderBy(F.desc("rel_err"), *ties).limit(k)


def deciles(errors: DataFrame, *ties: str) -> DataFrame:
    w = Window.orderBy("rel_err", *ties)
    return errors.withColumn("decile", F.ntile(10).over(w)).withColumn("rank_share", F.percent_rank().over(w))
