"""What a publication discloses."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spark_perturb.functions import params


def transition_long(plan_rows: DataFrame) -> DataFrame:
    """(sub_id, x, y, prob): the matrix of each sub-table. Quadratic in the domain; for audits."""
    d = plan_rows.select("sub_id", "m", "amp", "domain").withColumn("x", F.explode("domain")).withColumn("y", F.explode("domain"))
    diagonal = F.when(F.col("amp").isNull(), 1.0).otherwise(F.col("amp") / (F.col("m") - 1 + F.col("amp")))
    off = F.when(F.col("amp").isNull(), 0.0).otherwise(1 / (F.col("m") - 1 + F.col("amp")))
    return d.select("sub_id", "x", "y", F.when(F.col("x") == F.col("y"), diagonal).otherwise(off).alias("prob"))


def check_amplification(matrix: DataFrame, tolerance: float = 1e-9) -> DataFrame:
    """(sub_id, y, ratio): the largest ratio of two inputs' chances to give y; null where some chance is 0."""
    g = matrix.groupBy("sub_id", "y").agg(F.max("prob").alias("high"), F.min("prob").alias("low"))
    return g.select("sub_id", "y", F.when(F.col("low") > tolerance, F.col("high") / F.col("low")).alias("ratio"))


def posterior_audit(plan_rows: DataFrame) -> DataFrame:
    """(sub_id, x, y, posterior): an observer's belief in x after seeing y, with the sub-table's shares as the prior."""
    prior = plan_rows.select("sub_id", F.explode("counts").alias("x", "freq"))
    m = transition_long(plan_rows).join(prior, ["sub_id", "x"])
    joint = F.col("freq") * F.col("prob")
    return m.withColumn("joint", joint).withColumn("posterior", F.col("joint") / F.sum("joint").over(Window.partitionBy("sub_id", "y"))).select("sub_id", "x", "y", "posterior")


def posterior_closed(plan_rows: DataFrame) -> DataFrame:
    """(sub_id, x, posterior) of each value seen as itself, in closed form."""
    prior = plan_rows.select("sub_id", "n", "amp", F.explode("counts").alias("x", "freq"))
    return prior.select("sub_id", "x", params.posterior_same(F.col("amp"), F.col("freq") / F.col("n")).alias("posterior"))


def posterior_empirical(original: DataFrame, published: DataFrame) -> DataFrame:
    """(sub_id, x, y, cnt, share): how often y stands for x in one instance; for the publisher, who has both."""
    both = published.select("row_key", "sub_id", "y").join(original.select("row_key", F.col("code").alias("x")), "row_key")
    counts = both.groupBy("sub_id", "x", "y").agg(F.count("*").alias("cnt"))
    return counts.withColumn("share", F.col("cnt") / F.sum("cnt").over(Window.partitionBy("sub_id", "y")))


def subdomain_disclosure(plan_rows: DataFrame) -> DataFrame:
    """(sub_id, m, bits): a row's secret is certain to lie in its sub-domain; m values, and their entropy."""
    p = plan_rows.select("sub_id", "n", "m", F.explode("counts").alias("x", "freq")).withColumn("p", F.col("freq") / F.col("n"))
    return p.groupBy("sub_id", "m").agg((-F.sum(F.col("p") * F.log2("p"))).alias("bits"))


def missing_values(plan_rows: DataFrame) -> DataFrame:
    """(sub_id, code): values of the whole domain that a sub-table cannot show."""
    own = plan_rows.select("sub_id", F.explode("domain").alias("code"))
    grid = plan_rows.select("sub_id").crossJoin(own.select("code").distinct())
    return grid.join(own, ["sub_id", "code"], "left_anti")
