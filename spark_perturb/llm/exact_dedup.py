"""Exact deduplication: two passes with Bloom filters, DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spark_perturb.llm.common import SPACE, bitmap_table, col, filter_bits, flagged, fresh, positions, written


def normalised(text: Column) -> Column:
    """The text without white space; a null text counts as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), f"[{SPACE}]+", "")


def repeated_filter(keys: DataFrame, sha: str, bits: int | None = None) -> tuple[DataFrame, int]:
    """First pass: a Bloom filter of the keys that two or more rows may have, as ``(word, map)``, and its bits.

    What is seen once and what is seen again is told apart by a filter of one hash and 2**63 places, too sparse to be
    kept as bits: it is kept as (place, count), summed within each task before one number a key moves. It never fills
    up. Only places seen again enter the filter that is broadcast, so its size follows the repeated keys."""
    again = written(keys.select(F.xxhash64(col(sha)).alias("place")).groupBy("place").count().filter("count > 1").select("place"), "dedup-again")
    bits = bits or filter_bits(again.count())
    return written(bitmap_table(again.select(F.explode(F.array(*positions(F.col("place"), bits))).alias("at"))), "dedup-filter"), bits


def maybe_repeated(rows: DataFrame, sha: str, bits: int | None = None) -> DataFrame:
    """Second pass: ``rows`` with a boolean ``again``, false only where no other row has the same key. No exchange."""
    table, bits = repeated_filter(rows, sha, bits)
    return flagged(rows, F.xxhash64(col(sha)), table, "again", bits)


def _winner(rows: DataFrame) -> DataFrame:
    order = F.struct("n_cp", F.col("doc_id").isNotNull().alias("known"), F.bitwise_not("doc_id").alias("id"), F.bitwise_not("row_no").alias("row"), "mark")
    return rows.groupBy("sha").agg(F.count("*").alias("group_size"), F.max(order).alias("best"))


def _keyed(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """doc_id, row_no, n_cp, sha and mark (a fast hash of the text as it is) of each row; texts are hashed here alone."""
    text = F.coalesce(col(text_col), F.lit(""))
    return written(
        df.select(
            col(id_col).cast("long").alias("doc_id"),
            F.monotonically_increasing_id().alias("row_no"),
            F.length(text).cast("long").alias("n_cp"),
            F.sha2(normalised(text).cast("binary"), 256).alias("sha"),
            _mark(text_col),
        ),
        "dedup-keys",
    )


def _mark(text_col: str) -> Column:
    return F.xxhash64(col(text_col), col(text_col).isNull()).alias("mark")


def dedup_report(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", bits: int | None = None) -> DataFrame:
    """One row per row of ``df``: doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal when they are identical without white space; null counts as empty, and all empty texts are one
    group. Of a group the row with the most code points stays, then the smallest id (null ids last); of rows that
    agree even in that, exactly one is marked kept. Other columns of ``df`` are not read. An empty table gives an
    empty result. Keys that the filter shows to be alone pass straight through; the others are counted with partial
    sums and joined back by a join that adaptive execution can split, so a hot group never meets in one task.
    """
    rows = maybe_repeated(_keyed(df, id_col, text_col), "sha", bits)
    groups = written(_winner(rows.filter("again")), "dedup-groups")
    alone = rows.filter("not again").select(
        "doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"), F.col("sha").alias("text_sha256")
    )
    group = rows.filter("again").join(groups, "sha").select(
        "doc_id",
        F.bitwise_not("best.id").alias("keep_id"),
        "group_size",
        (F.col("row_no") == F.bitwise_not("best.row")).alias("kept"),
        F.col("sha").alias("text_sha256"),
    )
    return alone.unionByName(group)


def straight_share(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", bits: int | None = None) -> DataFrame:
    """One row: rows, straight (those that the filter lets pass without an exchange), alone (those that no other row
    equals): how much of the work the filter saves, and how much it could."""
    rows = maybe_repeated(_keyed(df, id_col, text_col), "sha", bits)
    alone = rows.groupBy("sha").count().filter("count = 1").agg(F.count("*").alias("alone"))
    return rows.agg(F.count("*").alias("rows"), F.count_if(~F.col("again")).alias("straight")).crossJoin(F.broadcast(alone))


def drop_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", bits: int | None = None) -> DataFrame:
    """The rows of ``df`` that :func:`dedup_report` keeps, with all their columns.

    Texts are normalised and hashed once; the second reading of ``df`` takes the fast hash of each text as it is, and
    a filter of the rows in real groups. Rows that it does not hold never move. The others meet the decision on their
    id and text by a join that adaptive execution can split; where rows repeat both, one of them stays.
    """
    rows = maybe_repeated(_keyed(df, id_col, text_col), "sha", bits)
    groups = _winner(rows.filter("again")).filter("group_size > 1").select("sha", "best")
    same = F.col("doc_id").eqNullSafe(F.bitwise_not("best.id")) & (F.col("mark") == F.col("best.mark"))
    members = rows.filter("again").join(written(groups, "dedup-groups"), "sha").select("doc_id", "mark", same.alias("stays"))
    decided = written(members.groupBy("doc_id", "mark").agg(F.max("stays").alias("stays"), F.count("*").alias("n")), "dedup-decided")
    places = written(decided.select(F.xxhash64("doc_id", "mark").alias("place")), "dedup-members")
    bits = bits or filter_bits(places.count())
    table = written(bitmap_table(places.select(F.explode(F.array(*positions(F.col("place"), bits))).alias("at"))), "dedup-filter")
    mark, key, flag, g_id, g_mark, stays, n = fresh(df, "mark", "key", "member", "g_id", "g_mark", "stays", "n")
    own = F.xxhash64(col(text_col), col(text_col).isNull())
    keyed = df.withColumns({mark: own, key: F.xxhash64(col(id_col).cast("long"), own)})
    read = flagged(keyed, col(key), table, flag, bits)
    side = decided.toDF(g_id, g_mark, stays, n)
    met = read.filter(col(flag)).join(side, col(id_col).cast("long").eqNullSafe(col(g_id)) & (col(mark) == col(g_mark)), "left")
    out = lambda x: x.select(*map(col, df.columns))
    once = met.filter(col(stays).isNull() | col(stays) & (col(n) == 1))
    many = met.filter(col(stays) & (col(n) > 1)).dropDuplicates([g_id, g_mark])
    return out(read.filter(~col(flag))).unionByName(out(once)).unionByName(out(many))
