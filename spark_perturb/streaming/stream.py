"""Streams of rows, randomized one by one under a fixed plan, and estimates over windows of what was published.

Rows are independent, so a row's noise needs no state: keyed digests give the same value on a retry or a restart,
which random numbers would not, and a second draw would tell more than the first. A plan fitted on the past can be
outrun by drift; :func:`monitor` tells the publisher, who has the originals.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spark_perturb.functions import params
from spark_perturb.operators.publish import SplitPublisher, bernoulli_assign, protected_table, randomize_split, reaudit, recounted_plan, small
from spark_perturb.plans.search import SplitPlan
from spark_perturb.sources.plans import load_plan, plan_table, save_plan, sub_tables


def read_events(spark: SparkSession, path: str, schema: str | None = None, files_per_trigger: int = 1) -> DataFrame:
    """A file stream of events; ``ts`` is cast to a timestamp with zone, as watermarks need."""
    schema = schema or "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def assign(stream: DataFrame, plan: SplitPlan, key: str) -> DataFrame:
    """``stream`` with sub_id drawn per row; stateless, the plan is broadcast. A value that no sub-table holds must not
    be published as it is, so its rows are left out, of a plan with one sub-table too."""
    return bernoulli_assign(stream, plan, key)


def randomize(stream: DataFrame, plan: SplitPlan, key: str, rng: str = "md5") -> DataFrame:
    """Published rows of a stream of (row_key, code, …). Rows with a value that the plan has not seen have no sub-table
    and are not published; :func:`unseen` has them."""
    return randomize_split(assign(stream, plan, key), plan_table(stream.sparkSession, plan), key, rng)


def unseen(rows: DataFrame, plan: SplitPlan) -> DataFrame:
    """The rows whose value is in no sub-table of the plan: what :func:`randomize` leaves out."""
    codes = sorted({c for s in plan.subs for c in s.counts})
    side = small(rows.sparkSession.createDataFrame([(c,) for c in codes], "known int"), len(codes))
    return rows.join(side, F.col("code") == F.col("known"), "left_anti")


def _grain(ts: str, window: str | None, slide: str | None, session: str | None) -> Column:
    if session:
        return F.session_window(ts, session).alias("window")
    return F.window(ts, window, slide).alias("window")


def windowed_cells(published: DataFrame, window: str | None = "1 day", slide: str | None = None, session: str | None = None, by: tuple[str, ...] = (), ts: str = "ts") -> DataFrame:
    """(window, by…, sub_id, y, cnt) of a batch or, behind a watermark, of a stream.

    A session belongs to the ``by`` columns alone, whatever is published in it; its cells are counted from a list of
    its rows' cells, so sessions should be by something that keeps them short, such as a user."""
    if not session:
        return published.groupBy(_grain(ts, window, slide, session), *by, "sub_id", "y").agg(F.count("*").alias("cnt"))
    lists = published.groupBy(_grain(ts, window, slide, session), *by).agg(F.collect_list(F.struct("sub_id", "y")).alias("cells"))
    counted = F.transform(F.array_distinct("cells"), lambda c: F.struct(c["sub_id"].alias("sub_id"), c["y"].alias("y"), F.size(F.filter("cells", lambda x: x == c)).cast("long").alias("cnt")))
    return lists.select("window", *by, F.explode(counted).alias("c")).select("window", *by, "c.sub_id", "c.y", "c.cnt")


def cells_to_estimates(cells: DataFrame, plan_rows: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """(start, end, by…, code, est): what a sink does with the counts of each window."""
    keys = ["start", "end", *by]
    flat = cells.select(F.col("window.start").alias("start"), F.col("window.end").alias("end"), *by, "sub_id", "y", "cnt")
    sizes = flat.groupBy(*keys, "sub_id").agg(F.sum("cnt").alias("size"))
    grid = sizes.join(F.broadcast(plan_rows.select("sub_id", "m", "amp", "domain")), "sub_id").withColumn("y", F.explode("domain")).drop("domain")
    full = grid.join(flat, [*keys, "sub_id", "y"], "left")
    cnt = F.coalesce("cnt", F.lit(0))
    est = F.when(F.col("amp").isNull(), cnt.cast("double")).otherwise(params.estimate(cnt, F.col("size"), F.col("m"), F.col("amp")))
    return full.groupBy(*keys, F.col("y").alias("code")).agg(F.sum(est).alias("est"))


def late_bounded(stream: DataFrame, watermark: str = "1 hour", ts: str = "ts") -> DataFrame:
    """Rows later than the watermark are dropped after randomization; estimates stay unbiased for those that count."""
    return stream.withWatermark(ts, watermark)


def deduplicated(stream: DataFrame, id_col: str = "event_id", watermark: str = "1 hour", ts: str = "ts") -> DataFrame:
    """One row per id: a row randomized twice would tell more than once."""
    return stream.withWatermark(ts, watermark).dropDuplicatesWithinWatermark([id_col])


def monitor(assigned: DataFrame, protected: list[int], post_cap: float, on_batch: Callable[[DataFrame, int], None], checkpoint: str):
    """Running counts per (sub_id, code); each batch hands ``on_batch`` (sub_id, n, share, alarm): alarm where the largest
    protected share has reached the posterior cap."""
    counts = assigned.groupBy("sub_id", "code").agg(F.count("*").alias("cnt"))

    def batch(df: DataFrame, epoch: int) -> None:
        on_batch(drift(df, protected, post_cap), epoch)

    return counts.writeStream.outputMode("complete").foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def drift(counts: DataFrame, protected: list[int], post_cap: float) -> DataFrame:
    g = counts.groupBy("sub_id").agg(F.sum("cnt").alias("n"), F.max(F.when(F.col("code").isin(protected), F.col("cnt"))).alias("top"))
    share = F.coalesce(F.col("top"), F.lit(0)) / F.col("n")
    return g.select("sub_id", "n", share.alias("share"), (share >= post_cap).alias("alarm"))


def audited(assigned: DataFrame, caps: tuple[float, float]) -> tuple[DataFrame, DataFrame]:
    """(rows with sub_id, plan rows of their own counts), every sub-table below the posterior cap.

    Sub-tables that are not are merged with the largest of the others, and if that does not do, all are: the share of a
    protected value in the whole is at most the prior cap."""
    protected = protected_table(assigned, caps[0])
    own = recounted_plan(assigned, protected, caps[1])
    subs = [(r["n"], r["sub_id"], r["attained"] >= caps[1]) for r in own.collect()]
    over = [sub for _, sub, bad in subs if bad]
    if over:
        largest = max(((n, sub) for n, sub, bad in subs if not bad), default=None)
        for merged in ([*over, *([largest[1]] if largest else [])], [sub for _, sub, _ in subs]):
            rows = assigned.withColumn("sub_id", F.when(F.col("sub_id").isin(merged), min(merged)).otherwise(F.col("sub_id")))
            own = recounted_plan(rows, protected, caps[1])
            if own.filter(F.col("attained") >= caps[1]).isEmpty():
                assigned = rows
                break
    reaudit(own, caps[1])
    return assigned, own


def publish_batches(stream: DataFrame, bind: Callable[[DataFrame], DataFrame], caps: tuple[float, float], key: str, path: str, checkpoint: str, plans: str | None = None):
    """Fits on each micro-batch and publishes the next with that plan, under a key of its own; the first is held back.

    A batch is dealt by the last plan, but its ratios come from its own counts and are audited before it is published,
    as a batch may drift from the last; see :func:`audited`. Plans are private tables under ``plans`` (beside the
    checkpoint by default), one for each batch, and under ``released`` what each published batch was randomized by.
    Each batch has a folder of its own under ``path``; a batch that runs again after a failure replaces what it wrote,
    and a restarted stream goes on with the plan it had. Rows with values new to the plan stay with the publisher,
    under ``unseen``."""
    plans = plans or f"{checkpoint.rstrip('/')}-plans"

    def batch(df: DataFrame, epoch: int) -> None:
        rows = bind(df)
        if epoch:
            subs = sub_tables(load_plan(df.sparkSession, f"{plans}/{epoch - 1}"))
            plan = SplitPlan(subs, [], [], [], set(), *caps, 0.0)
            unseen(rows, plan).write.mode("overwrite").parquet(f"{plans}/unseen/epoch={epoch}")
            assigned = assign(rows, plan, f"{key}-{epoch}")
            assigned, own = audited(assigned, caps)
            randomize_split(assigned, own, f"{key}-{epoch}").write.mode("overwrite").parquet(f"{path}/epoch={epoch}")
            own.write.mode("overwrite").parquet(f"{plans}/released/epoch={epoch}")
        p = SplitPublisher(*caps)
        save_plan(plan_table(df.sparkSession, p.fit(rows)), f"{plans}/{epoch}")

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def plan_at(events: DataFrame, versions: DataFrame) -> DataFrame:
    """Each event with the latest plan version in force at its time; ``versions`` is (version, since), a short list."""
    spans = versions.withColumn("until", F.lead("since").over(Window.orderBy("since")))
    return events.join(F.broadcast(spans), (F.col("ts") >= F.col("since")) & (F.col("until").isNull() | (F.col("ts") < F.col("until"))), "left").drop("since", "until")


def near_events(left: DataFrame, right: DataFrame, minutes: int = 10) -> DataFrame:
    """Pairs of one user's events within some minutes; on streams both sides need watermarks."""
    a, b = left.alias("a"), right.alias("b")
    span = F.expr(f"INTERVAL {minutes} MINUTES")
    return a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + span))
