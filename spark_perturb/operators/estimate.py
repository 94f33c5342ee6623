"""Estimates from published rows: histograms, count queries, whole GROUP BYs and cubes.

Plan rows are broadcast: ``plan_table`` and ``recounted_plan`` refuse to make larger ones than ``MAX_PLAN_VALUES``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spark_perturb.functions import params


def _domains(plan_rows: DataFrame) -> DataFrame:
    """(sub_id, code, m, amp): a row for each value of each sub-table's domain."""
    return plan_rows.select("sub_id", "m", "amp", F.explode("domain").alias("code"))


def _inverted(cnt: Column, size: Column) -> Column:
    return F.when(F.col("amp").isNull(), cnt.cast("double")).otherwise(params.estimate(cnt, size, F.col("m"), F.col("amp")))


def reconstruct(published: DataFrame, plan_rows: DataFrame, post: str | None = None, method: str = "closed") -> DataFrame:
    """(code, est): the whole table's histogram. Every value of a domain gets an estimate, published or not; over a
    split the sub-tables' estimates add up. ``inverse`` applies the matrix's closed inverse instead, to the same end.
    ``clip`` moves estimates into range and rescales them: smaller errors, but biased."""
    if method == "inverse":
        out = _reconstruct_inverse(published, plan_rows)
    else:
        out = estimate_group_by(published, plan_rows, []).select("code", "est")
    if post == "clip":
        n = published.count()
        cut = F.greatest(F.lit(0.0), F.least(F.lit(float(n)), F.col("est")))
        out = out.withColumn("est", cut)
        out = out.withColumn("est", F.col("est") * n / F.sum("est").over(Window.partitionBy(F.lit(1))))
    return out


def _reconstruct_inverse(published: DataFrame, plan_rows: DataFrame) -> DataFrame:
    """Counts times the inverse: (1/p) on the diagonal less q/p everywhere, by rows of (y, x)."""
    counts = published.groupBy("sub_id", "y").agg(F.count("*").alias("cnt"))
    d = _domains(plan_rows)
    pairs = d.join(counts, "sub_id")
    weight = F.when(F.col("amp").isNull(), F.when(F.col("code") == F.col("y"), 1.0).otherwise(0.0)).otherwise(
        F.when(F.col("code") == F.col("y"), (F.col("m") - 1 + F.col("amp")) / (F.col("amp") - 1)).otherwise(0.0) - 1 / (F.col("amp") - 1)
    )
    return pairs.groupBy("code").agg(F.sum(F.col("cnt") * weight).alias("est"))


def estimate_group_by(published: DataFrame, plan_rows: DataFrame, public_cols: list[str]) -> DataFrame:
    """(public columns, code, est): every cell that has published rows, for every value of its sub-tables' domains.

    One aggregation of the rows to cells; sizes, zero cells and sums over sub-tables come from the cells."""
    cells = published.groupBy(*public_cols, "sub_id", "y").agg(F.count("*").alias("cnt"))
    return estimate_cells(cells, plan_rows, public_cols)


def estimate_cells(cells: DataFrame, plan_rows: DataFrame, public_cols: list[str]) -> DataFrame:
    """:func:`estimate_group_by` from (public columns, sub_id, y, cnt) on."""
    sizes = cells.groupBy(*public_cols, "sub_id").agg(F.sum("cnt").alias("size"))
    grid = sizes.join(F.broadcast(plan_rows.select("sub_id", "m", "amp", "domain")), "sub_id").withColumn("code", F.explode("domain")).drop("domain")
    on = [F.col(f"g.{c}").eqNullSafe(F.col(f"c.{c}")) for c in public_cols] + [F.col("g.sub_id") == F.col("c.sub_id"), F.col("g.code") == F.col("c.y")]
    cond = on[0]
    for x in on[1:]:
        cond = cond & x
    full = grid.alias("g").join(cells.alias("c"), cond, "left").select(*(F.col(f"g.{c}").alias(c) for c in public_cols), "code", "m", "amp", "size", F.coalesce("cnt", F.lit(0)).alias("cnt"))
    return full.groupBy(*public_cols, "code").agg(F.sum(_inverted(F.col("cnt"), F.col("size"))).alias("est"))


def spread_sets(cells: DataFrame, cols: list[str], max_dims: int) -> DataFrame:
    """``cells`` once for every subset of up to ``max_dims`` of ``cols``: gid numbers the subset as grouping_id does,
    the other columns are null. An expansion of cells, in one plan; what follows sums them up."""
    n = len(cols)
    gids = [g for g in range(1 << n) if n - g.bit_count() <= max_dims]
    out = cells.withColumn("gid", F.explode(F.array(*map(F.lit, gids))))
    return out.withColumns({c: F.when(F.col("gid").bitwiseAND(1 << (n - 1 - i)) == 0, F.col(c)) for i, c in enumerate(cols)})


def estimate_cube(published: DataFrame, plan_rows: DataFrame, cols: list[str], max_dims: int = 2) -> DataFrame:
    """(gid, columns or null, code, est) for all subsets of up to ``max_dims`` columns. The rows are aggregated once, to
    the finest cells; the grouping sets expand those."""
    cells = published.groupBy(*cols, "sub_id", "y").agg(F.count("*").alias("cnt"))
    sets = spread_sets(cells, cols, max_dims).groupBy("gid", *cols, "sub_id", "y").agg(F.sum("cnt").alias("cnt"))
    return estimate_cells(sets, plan_rows, ["gid", *cols])


def estimate_count(published: DataFrame, plan_rows: DataFrame, cond: Column, value: int) -> DataFrame:
    """(size, est): one count query. The public condition reaches the scan; the value must not, since sizes need all
    rows that meet the condition. A sub-table without the value in its domain adds nothing."""
    parts = published.filter(cond).groupBy("sub_id").agg(F.count("*").alias("size"), F.count(F.when(F.col("y") == value, 1)).alias("cnt"))
    side = F.broadcast(plan_rows.select("sub_id", "m", "amp", F.array_contains("domain", value).alias("has")))
    joined = parts.join(side, "sub_id")
    return joined.agg(F.coalesce(F.sum("size"), F.lit(0)).alias("size"), F.coalesce(F.sum(F.when(F.col("has"), _inverted(F.col("cnt"), F.col("size"))).otherwise(0.0)), F.lit(0.0)).alias("est"))


def with_estimation_weights(published: DataFrame, plan_rows: DataFrame, value: int, name: str = "weight") -> DataFrame:
    """``published`` with a weight for each row; the sum of weights over any set of rows estimates how many of them
    hold ``value``. Any SUM pipeline, streams too, then gives estimates."""
    side = F.broadcast(plan_rows.select(F.col("sub_id").alias("w_sub"), "m", "amp", F.array_contains("domain", value).alias("has")))
    hit = F.when(F.col("y") == value, 1.0).otherwise(0.0)
    weight = F.when(F.col("amp").isNull(), hit).when(F.col("has"), hit * (F.col("m") - 1 + F.col("amp")) / (F.col("amp") - 1) - 1 / (F.col("amp") - 1)).otherwise(0.0)
    return published.join(side, F.col("sub_id") == F.col("w_sub")).withColumn(name, weight).drop("w_sub", "m", "amp", "has")
