"""Streams: the same rows as the batch, after all input; estimates, drift, duplicates."""

from pyspark.sql import functions as F

from spark_perturb.operators import publish
from spark_perturb.plans import search
from spark_perturb.sources.plans import load_plan, plan_table, sub_tables
from spark_perturb.sources.specs import SPECS
from spark_perturb.streaming import stream

SPEC = SPECS["value50"]


def bound(df):
    return df.select(F.expr(SPEC.row_key).alias("row_key"), "ts", "event_type", F.expr(SPEC.code).cast("int").alias("code"))


def fitted(spark, sf_dir):
    rows = SPEC.bind(spark.read.parquet(f"{sf_dir}/events.parquet"))
    p = publish.SplitPublisher(1 / 13, 1 / 3)
    return p.fit(rows)


def source(spark, sf_dir, tmp_path):
    spark.read.parquet(f"{sf_dir}/events.parquet").repartitionByRange(4, "event_id").write.parquet(str(tmp_path / "in"))
    return stream.read_events(spark, str(tmp_path / "in"))


def drain(df, tmp_path, name, mode="append"):
    df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start().awaitTermination()


def test_stream_equals_batch(spark, sf_dir, tmp_path):
    plan = fitted(spark, sf_dir)
    drain(stream.randomize(bound(source(spark, sf_dir, tmp_path)), plan, "k"), tmp_path, "released_stream")
    batch = stream.randomize(bound(spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))), plan, "k")
    got = spark.table("released_stream")
    assert got.count() == 1000 and got.select("row_key", "sub_id", "y").exceptAll(batch.select("row_key", "sub_id", "y")).count() == 0


def test_windowed_estimates(spark, sf_dir, tmp_path):
    plan = fitted(spark, sf_dir)
    pub = stream.randomize(stream.late_bounded(bound(source(spark, sf_dir, tmp_path)), "40 days"), plan, "k")
    drain(stream.windowed_cells(pub, "1 day"), tmp_path, "cells_stream", "complete")
    spark.table("cells_stream").write.parquet(str(tmp_path / "cells"))  # as a sink would
    est = stream.cells_to_estimates(spark.read.parquet(str(tmp_path / "cells")), plan_table(spark, plan))
    per_day = est.groupBy("start").agg(F.sum("est").alias("n"))
    assert abs(per_day.agg(F.sum("n")).first()[0] - 1000) < 1e-6


def test_monitor_and_duplicates(spark, sf_dir, tmp_path):
    plan = fitted(spark, sf_dir)
    seen = []
    rows = stream.assign(bound(source(spark, sf_dir, tmp_path)), plan, "k")
    stream.monitor(rows, sorted(plan.protected), 0.01, lambda df, epoch: seen.append(df.filter("alarm").count()), str(tmp_path / "monitor")).awaitTermination()
    assert seen and seen[-1] > 0
    twice = spark.read.parquet(str(tmp_path / "in"))
    twice.write.mode("append").parquet(str(tmp_path / "in"))
    drain(stream.deduplicated(stream.read_events(spark, str(tmp_path / "in"), files_per_trigger=100), watermark="40 days"), tmp_path, "once")
    assert spark.table("once").count() == 1000


def test_fit_then_publish_batches(spark, sf_dir, tmp_path):
    s = source(spark, sf_dir, tmp_path)
    stream.publish_batches(s, bound, (1 / 13, 1 / 2), "k", str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination()
    out = spark.read.parquet(str(tmp_path / "out"))
    assert 0 < out.count() < 1000 and out.select("epoch").distinct().count() == 3


def test_restart_goes_on_with_the_last_plan(spark, sf_dir, tmp_path):
    s = source(spark, sf_dir, tmp_path)
    whole = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    args = (bound, (1 / 13, 1 / 2), "k", str(tmp_path / "out"), str(tmp_path / "cp"))
    stream.publish_batches(s, *args).awaitTermination()
    before = {tuple(r) for r in spark.read.parquet(str(tmp_path / "out")).select("row_key", "sub_id", "y").collect()}
    whole.withColumn("event_id", F.col("event_id") + 100000).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    for p in (tmp_path / "cp" / "commits").glob("*3*"):  # as if lost between the batch's output and its commit
        p.unlink()
    stream.publish_batches(stream.read_events(spark, str(tmp_path / "in")), *args).awaitTermination()
    out = spark.read.parquet(str(tmp_path / "out"))
    after = {tuple(r) for r in out.select("row_key", "sub_id", "y").collect()}
    assert before < after and len(after) == out.count()
    seen = {r["row_key"] for r in whole.join(out, F.col("row_key") == F.col("event_id").cast("string")).select("row_key").collect()}
    held = {r["row_key"] for r in spark.read.parquet(str(tmp_path / "cp-plans" / "unseen")).select("row_key").collect()}
    new = {str(r["event_id"] + 100000) for r in whole.collect()}
    keys = {k for k, _, _ in after}
    assert not keys & held and keys | held >= new and len(new) == 1000 and 700 < len(seen) <= 750


def test_drifted_batch_is_audited(spark, tmp_path):
    """In the second batch one rare value holds nearly all of its sub-table; published as planned it would be over the cap."""
    schema = "event_id long, ts string, user_id long, event_type string, value double, props string"

    def put(first, codes):
        rows = [(first + i, "2024-01-01 00:00:00", 1, "a", 4.0 * c, "") for i, c in enumerate(codes)]
        df = spark.createDataFrame(rows, schema).withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1)
        df.write.mode("append").parquet(str(tmp_path / "in"))
        stream.publish_batches(stream.read_events(spark, str(tmp_path / "in")), bound, (0.2, 0.4), "k", str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination()
        return bound(df)

    frequent, rare = [c for c in range(6) for _ in range(150)], [c for c in range(20, 26) for _ in range(10)]
    put(0, frequent + rare)
    subs = sub_tables(load_plan(spark, str(tmp_path / "cp-plans" / "0")))
    assert len(subs) > 1
    least = min(subs, key=lambda s: s.n)  # its other values do not come again
    second = put(2000, [c for c in frequent if c not in least.counts] + [least.domain[-1]] * 12)
    planned = stream.assign(second, search.SplitPlan(subs, [], [], [], set(), 0.2, 0.4, 0.0), "k-1")
    assert publish.recounted_plan(planned, publish.protected_table(second, 0.2), 0.4).filter("attained >= 0.4").count() > 0
    put(4000, frequent + rare)
    released, out = spark.read.parquet(str(tmp_path / "cp-plans" / "released")), spark.read.parquet(str(tmp_path / "out"))
    assert released.filter("attained >= 0.4 or keep <= 0").count() == 0 and released.filter("epoch = 1").count() < len(subs)
    assert out.filter("epoch = 1").count() == second.count() and out.filter("epoch = 2").count() == len(frequent + rare) - held(spark, tmp_path, 2)


def held(spark, tmp_path, epoch):
    return spark.read.parquet(str(tmp_path / "cp-plans" / "unseen")).filter(F.col("epoch") == epoch).count()


def test_late_rows_and_update_mode(spark, tmp_path):
    """Behind a watermark of an hour: a row two days late is dropped, one half an hour late counts; update mode gives the
    counts that changed."""
    schema = "event_id long, ts timestamp, code int, row_key string"
    pub = lambda rows: spark.createDataFrame(rows, "event_id long, t string, sub_id int, y int").select("event_id", F.col("t").cast("timestamp").alias("ts"), "sub_id", "y")
    batches = ([(1, "2024-01-03 10:00:00", 0, 5)], [(2, "2024-01-03 09:30:00", 0, 5), (3, "2024-01-03 12:00:00", 0, 5)], [(4, "2024-01-01 00:00:00", 0, 5), (5, "2024-01-03 12:30:00", 0, 5)])
    for b in batches:
        pub(b).coalesce(1).write.mode("append").parquet(str(tmp_path / "late"))
    rows = spark.readStream.schema(pub(batches[0]).schema).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(str(tmp_path / "late"))
    drain(stream.windowed_cells(stream.late_bounded(rows, "1 hour"), "1 hour"), tmp_path, "late_cells", "update")
    got = {}
    for r in spark.table("late_cells").select(F.date_format("window.start", "dd HH").alias("at"), "cnt").collect():
        got[r["at"]] = max(r["cnt"], got.get(r["at"], 0))
    assert got == {"03 10": 1, "03 09": 1, "03 12": 2} and schema


def test_sessions_on_a_stream(spark, tmp_path):
    """A session is a user's, whatever is published in it."""
    rows = [(1, "2024-01-01 00:00:00", 0, 5), (1, "2024-01-01 00:20:00", 1, 7), (1, "2024-01-01 00:40:00", 0, 5), (2, "2024-01-01 00:00:00", 0, 5), (1, "2024-01-01 06:00:00", 0, 6), (9, "2024-01-09 00:00:00", 0, 1)]
    df = spark.createDataFrame(rows, "user_id long, t string, sub_id int, y int").select("user_id", F.col("t").cast("timestamp").alias("ts"), "sub_id", "y")
    df.coalesce(1).write.parquet(str(tmp_path / "s"))
    want = {(1, "00:00", 0, 5, 2), (1, "00:00", 1, 7, 1), (2, "00:00", 0, 5, 1), (1, "06:00", 0, 6, 1), (9, "00:00", 0, 1, 1)}
    flat = lambda c: {tuple(r) for r in c.select("user_id", F.date_format("window.start", "HH:mm"), "sub_id", "y", "cnt").collect()}
    assert flat(stream.windowed_cells(df, session="30 minutes", by=("user_id",))) == want
    live = spark.readStream.schema(df.schema).parquet(str(tmp_path / "s"))
    drain(stream.windowed_cells(stream.late_bounded(live, "1 hour"), session="30 minutes", by=("user_id",)), tmp_path, "sessions")
    assert flat(spark.table("sessions")) == {w for w in want if w[0] != 9}  # the last one is still open


def test_joins_of_streams(spark, sf_dir, tmp_path):
    """Stream with a static list of plan versions, and stream with stream within minutes, against the batch."""
    s = source(spark, sf_dir, tmp_path)
    batch = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    versions = spark.createDataFrame([(1, "2024-01-01 00:00:00"), (2, "2024-01-15 00:00:00")], "version int, t string").select("version", F.col("t").cast("timestamp").alias("since"))
    drain(stream.plan_at(s, versions).select("event_id", "version"), tmp_path, "versioned")
    assert spark.table("versioned").exceptAll(stream.plan_at(batch, versions).select("event_id", "version")).count() == 0 and spark.table("versioned").count() == 1000
    two = [stream.late_bounded(stream.read_events(spark, str(tmp_path / "in")).select("event_id", "user_id", "ts"), "40 days") for _ in range(2)]
    pairs = lambda a, b: stream.near_events(a, b, 600).select(F.col("a.event_id").alias("x"), F.col("b.event_id").alias("y"))
    drain(pairs(*two), tmp_path, "near_pairs")
    want = pairs(batch, batch)
    assert want.count() > 0 and {tuple(r) for r in spark.table("near_pairs").collect()} == {tuple(r) for r in want.collect()}
