"""Sharding by a two-pass external shuffle."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spark_perturb.llm.common import col, table_path

N_SHARDS = 24
SEED = 20240607
#: Bytes that a bucket holds on average; one bucket is shuffled in memory by one task.
BUCKET_BYTES = 2 << 20
#: Neighbouring buckets of a shard that go to one task, one after the other.
STRIPE_BUCKETS = 8
#: Bytes of rows alike in all columns from which they are dealt to buckets of their own. Others alike share a bucket.
ALIKE_BYTES = 32 * BUCKET_BYTES
#: Buckets, or kinds of rows alike, up to which a list of them is broadcast, a few dozen bytes each.
BROADCAST_BUCKETS = 1_000_000


def size_of(text: Column) -> Column:
    """Bytes of the text in UTF-8 (a null one: none) and eight more."""
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + 8


def shard_of(key: Column, shards: int, seed: int = SEED) -> Column:
    """The shard with the highest score among ``shards``, each scored by a hash of the key and its own number: one
    more shard takes only what scores highest there, and nothing moves between the others."""
    scores = [F.struct(F.xxhash64(key, F.lit(seed), F.lit(s)).alias("score"), F.lit(s).alias("s")) for s in range(shards)]
    return F.greatest(*scores)["s"] if shards > 1 else F.lit(0)


def free(df: DataFrame, *names: str) -> list[str]:
    """``names``, each with a number behind it where ``df`` has a column of that name (compared without case)."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        n, k = name, 0
        while n.lower() in taken:
            k += 1
            n = f"{name}_{k}"
        taken.add(n.lower())
        out.append(n)
    return out


def record_hash(df: DataFrame, seed: int = SEED) -> Column:
    """A hash of a whole row. Maps and variants, which have no order, are hashed by their text."""
    kinds = {f.name: f.dataType.simpleString() for f in df.schema.fields}
    odd = lambda t: "map<" in t or "variant" in t
    return F.xxhash64(F.lit(seed), *(F.to_json(F.struct(col(c))) if odd(t) else col(c) for c, t in kinds.items()))


def scattered(df: DataFrame, key: Column, shard: str, bucket: str, own: str, buckets: int, alike: DataFrame | None, shards: int = N_SHARDS, seed: int = SEED) -> DataFrame:
    """First pass: the shard by the key, then a bucket of the shard by a seeded hash of the whole record (``own``).

    Row numbers decide nothing but among rows alike in all columns that are listed in ``alike`` (own, parts): those go
    to several buckets."""
    rows = df.withColumn(shard, shard_of(key, shards, seed)).withColumn(own, record_hash(df, seed))
    if alike is None:
        return rows.withColumn(bucket, F.pmod(F.col(own), F.lit(buckets)).cast("int"))
    same, parts = free(rows, "same", "parts")
    rows = rows.join(F.broadcast(alike.toDF(same, parts)), F.col(own) == F.col(same), "left")
    salt = F.pmod(F.monotonically_increasing_id(), F.coalesce(F.col(parts), F.lit(1)))
    return rows.withColumn(bucket, F.pmod(F.col(own) + salt, F.lit(buckets)).cast("int")).drop(same, parts)


def shuffled(df: DataFrame, shard: str, bucket: str, own: str, place: str, stripe_buckets: int, seed: int = SEED) -> DataFrame:
    """Second pass: each bucket is loaded, put in order of its records' hashes, dealt into a seeded Fisher-Yates order
    and returned with ``place`` in it, so the order depends on the seed and the records alone. Some neighbouring
    buckets of a shard meet in one task, so a task writes files of few shards."""
    names = [f"c{k}" for k in range(len(df.columns))]
    at = dict(zip(df.columns, names, strict=True))

    def one(group: tuple, table: pa.Table) -> pa.Table:
        order = fisher_yates(table.num_rows, (seed, group[0].as_py(), group[2].as_py()))
        table = table.drop_columns("stripe").sort_by(at[own])
        return table.take(pa.array(order)).append_column("place", pa.array(np.arange(table.num_rows)))

    # plain names on the way: grouped functions do not take columns with dots in their names
    schema = ", ".join(f"{at[f.name]} {f.dataType.simpleString()}" for f in df.schema.fields)
    plain = df.toDF(*names).withColumn("stripe", F.floor(F.col(at[bucket]) / stripe_buckets)).repartition(at[shard], "stripe")
    return plain.groupBy(at[shard], "stripe", at[bucket]).applyInArrow(one, f"{schema}, place long").toDF(*df.columns, place).drop(own)


def fisher_yates(n: int, seed: tuple[int, ...]) -> np.ndarray:
    """A seeded uniform order of range(n): from the end down, each place swaps with one at or below it."""
    order = np.arange(n)
    draws = np.random.default_rng(seed).random(n)
    for i in range(n - 1, 0, -1):
        j = int(draws[i] * (i + 1))
        order[i], order[j] = order[j], order[i]
    return order


def write_shards(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", shards: int = N_SHARDS, seed: int = SEED) -> DataFrame:
    """Writes ``df`` as Parquet under ``path`` with a folder for each shard, in shuffled order, and returns what was
    written, read back: the columns of ``df``, shard, bucket and slot (gapless in each shard).

    The law is ``key``: the id and the number of shards decide. Null ids are one key; so are rows that repeat an id,
    which share a shard but, where they differ, not a bucket. Null texts have size 8. The order of a bucket depends on
    the seed and on the records in it, not on how the input is partitioned (but for rows alike in all columns, of over
    ``ALIKE_BYTES`` together). An empty table gives no files and no rows. Columns of ``df`` may have any name: where it
    has a shard, bucket or slot, the ones added get a number behind.
    """
    shard, bucket, slot, own, place = free(df, "shard", "bucket", "slot", "own_hash", "place_in_bucket")
    kinds = df.select(record_hash(df, seed).alias("own"), size_of(col(text_col)).alias("size")).groupBy("own").agg(F.sum("size").alias("bytes"))
    total, crowds = kinds.agg(F.coalesce(F.sum("bytes"), F.lit(0)), F.count_if(F.col("bytes") > ALIKE_BYTES)).first()
    buckets = max(4, -(-total // (shards * BUCKET_BYTES)))
    alike = kinds.filter(F.col("bytes") > ALIKE_BYTES).select("own", F.ceil(F.col("bytes") / ALIKE_BYTES).alias("parts")) if crowds else None
    if crowds > BROADCAST_BUCKETS:
        raise ValueError(f"{crowds} kinds of rows alike, over {BROADCAST_BUCKETS}: raise ALIKE_BYTES")
    key = F.coalesce(col(id_col).cast("string"), F.lit(""))
    stripe_buckets = STRIPE_BUCKETS
    rows = shuffled(scattered(df, key, shard, bucket, own, buckets, alike, shards, seed), shard, bucket, own, place, stripe_buckets, seed)
    rows.write.partitionBy(shard).parquet(path)
    back = df.sparkSession.read.schema(rows.schema).parquet(path)
    counts = back.groupBy(shard, bucket).count().toDF("s", "b", "n")
    before = counts.select("s", "b", F.coalesce(F.sum("n").over(Window.partitionBy("s").orderBy("b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    # one row for each bucket: their number is known, and beyond the bound the records move instead
    b_shard, b_bucket, b_before = free(back, "of_shard", "of_bucket", "rows_before")
    before = before.toDF(b_shard, b_bucket, b_before)
    before = F.broadcast(before) if buckets * shards <= BROADCAST_BUCKETS else before
    joined = back.join(before, (F.col(shard) == F.col(b_shard)) & (F.col(bucket) == F.col(b_bucket)))
    return joined.select(*(col(c) for c in df.columns), shard, bucket, (F.col(b_before) + F.col(place)).alias(slot))


def shard_report(docs: DataFrame, shards: int = N_SHARDS) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of the written shards, from the records read back."""
    out = write_shards(docs.select("doc_id", "text"), table_path(docs.sparkSession, "shards"), shards=shards)
    key = F.coalesce(F.col("doc_id").cast("string"), F.lit(""))
    return out.select(
        "doc_id",
        size_of(F.col("text")).alias("size"),
        F.crc32(F.coalesce("text", F.lit("")).cast("binary")).alias("text_crc32"),
        F.lit("key").alias("law"),
        "shard",
        "slot",
        shard_of(key, shards + 1).alias("grown_shard"),
    )
