"""Arrow functions for users who need them; the engine itself stays with native expressions."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from spark_perturb.plans.search import carve_blocks, plan_split


@F.pandas_udf(T.DoubleType())
def keep_udf(m: pd.Series, amp: pd.Series) -> pd.Series:
    """The keep probability, vectorized; equals the native expression."""
    return (amp - 1) / (m - 1 + amp)


@F.pandas_udf(T.DoubleType())
def entropy_udaf(counts: pd.Series) -> float:
    """Entropy in bits of a group's counts."""
    p = counts / counts.sum()
    p = p[p > 0]
    return float(-(p * np.log2(p)).sum())


@F.udtf(returnType=T.StructType([T.StructField("block", T.IntegerType()), T.StructField("code", T.IntegerType()), T.StructField("cnt", T.LongType())]))
class BlockTable:
    """(codes, counts, theta) -> carved blocks as rows."""

    def eval(self, codes: list[int], counts: list[int], theta: int):
        for b, block in enumerate(carve_blocks(dict(zip(codes, counts, strict=True)), theta)):
            for c in sorted(block):
                yield b, c, block[c]


def strata_plans(hist: DataFrame, stratum: str, prior_cap: float, post_cap: float, delta: float = 0.05) -> DataFrame:
    """One plan for each stratum, fitted in parallel from (stratum, code, freq): for domains too large for one driver.
    A stratum's histogram is one group; rows never are."""
    kind = dict(hist.dtypes)[stratum]

    def fit(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        plan = plan_split(dict(zip(pdf["code"].tolist(), pdf["freq"].tolist(), strict=True)), prior_cap, post_cap, delta)
        rows = [(key[0], s.sub_id, s.n, len(s.counts), s.attained, None if math.isinf(s.amp) else s.amp, s.keep) for s in plan.subs]
        return pd.DataFrame(rows, columns=[stratum, "sub_id", "n", "m", "attained", "amp", "keep"])

    return hist.groupBy(stratum).applyInPandas(fit, f"{stratum} {kind}, sub_id int, n long, m int, attained double, amp double, keep double")


def arrow_randomize(rows: DataFrame, domain: list[int], keep: float, seed: int) -> DataFrame:
    """The whole-domain randomizer in Arrow batches, for comparison with the native one; its noise depends on the
    partitioning, so it is not used for releases."""

    def batches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rng, values = np.random.default_rng(seed), np.array(domain, np.int32)
        for b in it:
            code = b.column(b.schema.get_field_index("code")).to_numpy(zero_copy_only=False)
            y = np.where(rng.random(len(code)) < keep, code, values[rng.integers(0, len(values), len(code))])
            yield pa.RecordBatch.from_arrays([pa.array(y.astype(np.int32))], ["y"])

    return rows.select("code").mapInArrow(batches, "y int")


def register_sql(spark: SparkSession) -> None:
    """keep_of(m, amp) as an Arrow function, estimate_of(cnt, size, m, amp) as a SQL one, blocks_of(...) as a table."""
    spark.udf.register("keep_of", keep_udf)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION estimate_of(cnt DOUBLE, size DOUBLE, m DOUBLE, amp DOUBLE) RETURNS DOUBLE RETURN ((m - 1 + amp) * cnt - size) / (amp - 1)")
    spark.udtf.register("blocks_of", BlockTable)
