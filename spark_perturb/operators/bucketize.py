"""Competing publications: diverse buckets, suppression, and two unsafe or weak splits."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spark_perturb.functions.digest import uniform
from spark_perturb.operators.estimate import spread_sets
from spark_perturb.operators.publish import collect_histogram, histogram, ranked, small
from spark_perturb.plans.search import SplitPlan, carve_blocks, suppression_cap


def is_eligible(rows: DataFrame, diversity: int) -> DataFrame:
    """(n, top, eligible): whether no value has over one row in ``diversity``."""
    return histogram(rows).agg(F.sum("freq").alias("n"), F.max("freq").alias("top")).withColumn("eligible", F.col("top") * diversity <= F.col("n"))


def suppress(rows: DataFrame, diversity: int, key: str, method: str = "bucketed", hist: dict[int, int] | None = None) -> DataFrame:
    """Rows left when every value is cut to the largest count that makes the table eligible; which go is drawn. The
    values cut are the most frequent ones, so their rows are dealt to buckets (``rank`` sorts each in one task)."""
    cap = suppression_cap(hist if hist is not None else collect_histogram(rows), diversity)
    return ranked(rows, f"{key}|suppress", method).filter(F.col("rank") < cap).drop("rank")


def bucketize(rows: DataFrame, diversity: int, key: str, method: str = "bucketed", hist: dict[int, int] | None = None) -> tuple[DataFrame, DataFrame]:
    """(public rows with bucket, counts by bucket and code). No bucket gives a value more than one row in ``diversity``.

    Taking one row of each of the most frequent values at a time is, in counts, carving at that level: a block of
    height h is h buckets, and a row's bucket is its block and its rank in the block; so one pass over ranked rows
    replaces the row-at-a-time loop. The last block, from which nothing more can be taken, is one bucket."""
    hist = hist if hist is not None else collect_histogram(rows)
    n = sum(hist.values())
    if hist and max(hist.values()) * diversity > n:
        raise ValueError("not eligible: the most frequent value has over one row in diversity; suppress first")
    r = placed(rows, diversity, key, method, hist)
    bucket = F.col("block") * (1 << 40) + F.when(F.col("level") == 1, F.col("rank") - F.col("lo")).otherwise(0)
    dealt = r.withColumn("bucket", bucket).drop("block", "lo", "level", "rank")
    return dealt.drop("code"), dealt.groupBy("bucket", "code").agg(F.count("*").alias("cnt"))


def block_plan(hist: dict[int, int], diversity: int) -> SplitPlan:
    """The blocks that buckets are made of, as a plan with quotas."""
    blocks = carve_blocks(hist, diversity)
    return SplitPlan([], blocks, list(range(len(blocks))), [[k] for k in range(len(blocks))], set(hist), 0, 1, 0)


def placed(rows: DataFrame, diversity: int, key: str, method: str, hist: dict[int, int]) -> DataFrame:
    """``rows`` with rank, block, the value's least rank in the block (lo) and whether each rank of it is a bucket (level).

    All buckets of a block hold the same values equally often, so what spreads counts over a bucket's rows may sum up
    rows and counts by block first: sums over its buckets of rows times the same share."""
    plan = block_plan(hist, diversity)
    blocks = plan.blocks
    table = [(c, b, lo, hi, int(len(blocks[b]) == diversity and len(set(blocks[b].values())) == 1)) for c, b, _, lo, hi in plan.quotas()]
    q = small(rows.sparkSession.createDataFrame(table, "q_code int, block long, lo long, hi long, level int"), len(table))
    r = ranked(rows, key, method)
    return r.join(q, (F.col("code") == F.col("q_code")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))).drop("q_code", "hi")


def greedy_buckets(codes: list[int], diversity: int) -> list[list[int]]:
    """Row-at-a-time buckets for small inputs: one row of each of the ``diversity`` most frequent values; leftovers go
    to buckets that lack their value."""
    left: dict[int, int] = {}
    for c in codes:
        left[c] = left.get(c, 0) + 1
    out: list[list[int]] = []
    while len(top := sorted((-f, c) for c, f in left.items() if f)) >= diversity:
        out.append([c for _, c in top[:diversity]])
        for c in out[-1]:
            left[c] -= 1
    for c, f in sorted(left.items()):
        for _ in range(f):
            next(b for b in out if c not in b).append(c)
    return out


def bucket_estimates(public_rows: DataFrame, counts: DataFrame, public_cols: list[str]) -> DataFrame:
    """(public columns, code, est): each bucket's counts spread evenly over its rows."""
    per = public_rows.groupBy("bucket", *public_cols).agg(F.count("*").alias("rows"))
    sized = counts.withColumn("size", F.sum("cnt").over(Window.partitionBy("bucket")))
    return per.join(sized, "bucket").groupBy(*public_cols, "code").agg(F.sum(F.col("rows") * F.col("cnt") / F.col("size")).alias("est"))


def bucket_cube(public_rows: DataFrame, counts: DataFrame, cols: list[str], max_dims: int = 2) -> DataFrame:
    """(gid, columns or null, code, est) for all subsets of up to ``max_dims`` columns."""
    per = public_rows.groupBy("bucket", *cols).agg(F.count("*").alias("rows"))
    return spread_counts(per, counts, cols, max_dims)


def spread_counts(per: DataFrame, counts: DataFrame, cols: list[str], max_dims: int = 2, keys: list[str] | None = None) -> DataFrame:
    """:func:`bucket_cube` from (bucket, columns, rows) on; ``keys`` are further columns of ``per`` that the result keeps."""
    keys = keys or []
    sets = spread_sets(per, cols, max_dims).groupBy(*keys, "gid", "bucket", *cols).agg(F.sum("rows").alias("rows"))
    sized = counts.withColumn("size", F.sum("cnt").over(Window.partitionBy("bucket")))
    return sets.join(sized, "bucket").groupBy(*keys, "gid", *cols, "code").agg(F.sum(F.col("rows") * F.col("cnt") / F.col("size")).alias("est"))


def rolled_up(rows: DataFrame, widths: dict[str, int]) -> DataFrame:
    """``rows`` with numeric public columns generalized to the lower edge of their interval of the given width."""
    return rows.withColumns({c: (F.floor(F.col(c) / w) * w).cast("int") for c, w in widths.items()})


def rolled_up_groups(rows: DataFrame, cols: list[str], widths: dict[str, int], diversity: int) -> DataFrame:
    """(columns, n, top, eligible): the groups that generalization makes, and whether no value has over one row in
    ``diversity`` in them. Rows are summed up to cells before they meet in groups, so a large group is no single task."""
    cells = rolled_up(rows, widths).groupBy(*cols, "code").agg(F.count("*").alias("cnt"))
    return cells.groupBy(*cols).agg(F.sum("cnt").alias("n"), F.max("cnt").alias("top")).withColumn("eligible", F.col("top") * diversity <= F.col("n"))


def rolled_up_estimates(rows: DataFrame, cols: list[str], widths: dict[str, int]) -> DataFrame:
    """(columns, code, est): counts of the original cells as a reader of the generalized table would guess them, spread
    evenly over each interval. A null column is a cell of its own."""
    cells = rolled_up(rows, widths).groupBy(*cols, "code").agg(F.count("*").cast("double").alias("est"))
    for c, w in widths.items():
        if w > 1:
            known = F.col(c).isNotNull()
            cells = cells.withColumn("est", F.when(known, F.col("est") / w).otherwise(F.col("est")))
            cells = cells.withColumn(c, F.explode(F.when(known, F.sequence(F.col(c), F.col(c) + (w - 1))).otherwise(F.array(F.lit(None).cast("int")))))
    return cells.select(*cols, "code", "est")


def domain_split(rows: DataFrame, parts: dict[int, int]) -> DataFrame:
    """``rows`` with sub_id by a split of the domain itself: unsafe, as a part can be dominated by one value."""
    expr = F.create_map(*(F.lit(x) for kv in parts.items() for x in kv))
    return rows.withColumn("sub_id", expr[F.col("code")])


def random_split(rows: DataFrame, k: int, key: str) -> DataFrame:
    """``rows`` with sub_id drawn evenly: the ablation without any care for values."""
    return rows.withColumn("sub_id", F.floor(uniform(key, "random-split", F.col("row_key")) * k).cast("int"))

