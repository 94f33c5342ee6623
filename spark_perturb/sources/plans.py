"""Plans as tables: private for the publisher, public for the analyst."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spark_perturb.plans.search import SplitPlan, SubTable

PLAN = "sub_id int, n long, m int, attained double, amp double, keep double, swap double, domain array<int>, counts map<int,long>"


#: Domain values that all sub-tables of a plan may have together, as plans are broadcast: 80 MB.
MAX_PLAN_VALUES = 20_000_000


def plan_table(spark: SparkSession, plan: SplitPlan) -> DataFrame:
    """One row per sub-table; amp is null where it is infinite. Fails for a plan too large to be broadcast."""
    values = sum(len(s.counts) for s in plan.subs)
    if values > MAX_PLAN_VALUES:
        raise ValueError(f"{values} domain values, over {MAX_PLAN_VALUES}: fit a plan per stratum of the domain instead")
    rows = [(s.sub_id, s.n, len(s.counts), s.attained, None if math.isinf(s.amp) else s.amp, s.keep, s.swap, s.domain, dict(s.counts)) for s in plan.subs]
    return spark.createDataFrame(rows, PLAN)


def local_plan(plan_rows: DataFrame) -> DataFrame:
    """Plan rows that were computed, as a local table. Fails, before the driver holds more, for a plan too large to be
    broadcast."""
    rows, values = [], 0
    for r in plan_rows.toLocalIterator():
        values += len(r["domain"])
        if values > MAX_PLAN_VALUES:
            raise ValueError(f"over {MAX_PLAN_VALUES} domain values: fit a plan per stratum of the domain instead")
        rows.append(r)
    return plan_rows.sparkSession.createDataFrame(rows, plan_rows.schema)


def public_plan(plan_rows: DataFrame) -> DataFrame:
    """What an analyst needs and no more: sizes, domains, ratios. Counts and attained caps stay with the publisher;
    the ratio still tells the attained cap to who knows the posterior cap."""
    return plan_rows.drop("attained", "counts")


def export_public_plan(plan_rows: DataFrame, path: str) -> None:
    public_plan(plan_rows).coalesce(1).write.mode("overwrite").json(path)


def save_plan(plan_rows: DataFrame, path: str) -> None:
    plan_rows.write.mode("overwrite").parquet(path)


def load_plan(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(PLAN).parquet(path)


def sub_tables(plan_rows: DataFrame) -> list[SubTable]:
    """A saved private plan back as objects."""
    rows = plan_rows.orderBy("sub_id").collect()
    return [SubTable(r["sub_id"], dict(r["counts"]), r["attained"], math.inf if r["amp"] is None else r["amp"], r["keep"], r["swap"]) for r in rows]


def quota_table(spark: SparkSession, plan: SplitPlan) -> DataFrame:
    return spark.createDataFrame(plan.quotas(), "code int, block int, sub_id int, lo long, hi long")


def write_published(published: DataFrame, path: str) -> None:
    """The published rows, one folder for each sub-table, so that a reader of one scans no other."""
    published.write.mode("overwrite").partitionBy("sub_id").parquet(path)


def register(published: DataFrame, plan_rows: DataFrame, prefix: str = "released") -> None:
    """Temporary views for SQL users: the rows and the public plan."""
    published.createOrReplaceTempView(f"{prefix}_rows")
    public_plan(plan_rows).createOrReplaceTempView(f"{prefix}_plan")
