"""Connected components of an edge table, distributed from start to end."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_perturb.llm.common import written


def _minima(pairs: DataFrame, name: str) -> DataFrame:
    """The least neighbour of each node. Written out, so that the join that follows has a plain exchange on both
    sides and adaptive execution can split a hot node."""
    return written(pairs.groupBy("u").agg(F.min("v").alias("low")), name)


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """``(node, root)`` for every node that has an edge to another node; root is the least node of its component.

    Alternates two contractions until the edge set stops changing: every node hands its larger neighbours to the
    least node it knows, then every node points itself and its smaller neighbours at the least of them. Each round
    costs a number of rows linear in the edges, the number of rounds is logarithmic, and no component is ever
    brought together in one task. Loops and null ends are ignored; repeated edges count once.
    """
    e = written(
        edges.filter(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct(),
        "edges",
    )
    mark = None
    for _ in range(max_rounds):
        n, digest = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if not n or (n, digest) == mark:
            break
        mark = (n, digest)
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = _minima(both, "low").withColumn("low", F.least("u", "low"))
        big = written(
            both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("low").alias("v")).distinct(), "big"
        )
        low = _minima(big, "low")
        e = written(
            big.join(low, "u")
            .select(F.explode(F.array(F.struct("u", F.col("low").alias("v")), F.struct(F.col("v").alias("u"), F.col("low").alias("v")))).alias("x"))
            .select("x.*")
            .filter("u != v")
            .distinct(),
            "edges",
        )
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(
        e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    )
