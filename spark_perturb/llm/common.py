"""Helpers shared by the training-data operators."""

from __future__ import annotations

import os
import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: the white space that the operators' contracts name, as a character class.
SPACE = "\\x20\\x09-\\x0D"


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``. Where that is unset, a temporary one if the master is
    local (tests); on a cluster, whose machines would each write a folder of their own, it raises."""
    conf = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if conf:
        return conf
    if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir is unset: the operators need a folder that all machines share")
    own = os.path.join(tempfile.gettempdir(), "spark_perturb_shared")
    return f"file://{own}"


def table_path(spark: SparkSession, name: str) -> str:
    """A path in the shared folder that no other table has."""
    return f"{shared_dir(spark)}/spark_perturb/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: cuts lineage, survives lost executors, fixes row numbers."""
    path = table_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def removed(*tables: DataFrame) -> None:
    """Deletes tables of :func:`written` that nothing reads again; on any file system that Spark writes to."""
    for df in tables:
        for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            if "/spark_perturb/" not in folder:
                raise ValueError(f"not a table of the operators: {folder}")
            path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(df: DataFrame, *bases: str) -> list[str]:
    """Column names starting with ``bases`` that no column of ``df`` has (compared without case)."""
    taken = {c.lower() for c in df.columns}
    out = []
    for base in bases:
        name, n = f"__{base}", 0
        while name.lower() in taken:
            n += 1
            name = f"__{base}_{n}"
        taken.add(name.lower())
        out.append(name)
    return out


def col(name: str) -> Column:
    """The column of exactly this name, dots and back-quotes included."""
    return F.col("`" + name.replace("`", "``") + "`")


def remainder(id_col: str, n: int) -> Column:
    """crc32(id as text) mod n; null for a null id."""
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(n))


# ---- Bloom filters that are broadcast -------------------------------------------------------------------------------

#: Bits of a filter: so many for each key, within bounds (4 MB to 64 MB). A fuller filter lets more rows through to an
#: exact step, nothing else.
KEY_BITS, LEAST_BITS, MOST_BITS = 16, 1 << 25, 1 << 29


def filter_bits(keys: int) -> int:
    """The power of two that gives each key its bits, within the bounds of what is broadcast."""
    return min(MOST_BITS, max(LEAST_BITS, 1 << (keys * KEY_BITS - 1).bit_length())) if keys else LEAST_BITS


def positions(key: Column, bits: int) -> list[Column]:
    return [F.pmod(F.xxhash64(key, F.lit(seed)), F.lit(bits)) + 1 for seed in (1, 2)]


def bitmap_table(at: DataFrame) -> DataFrame:
    """``(word, map)`` of the positions in a column ``at``: at most bits / 32768 rows of 4 KB."""
    return at.groupBy(F.bitmap_bucket_number("at").alias("word")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("at")).alias("map"))


def _is_set(bitmap: Column, at: Column) -> Column:
    bit = F.bitmap_bit_position(at)
    byte = F.conv(F.hex(F.substring(bitmap, (F.floor(bit / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    return F.coalesce(F.getbit(byte, (bit % 8).cast("int")) == 1, F.lit(False))


def flagged(rows: DataFrame, key: Column, table: DataFrame, flag: str, bits: int) -> DataFrame:
    """``rows`` with a boolean ``flag``, false only where the filter ``table`` does not hold the key. No exchange."""
    out, tests = rows, []
    words, bitmaps = fresh(rows, "word", "word"), fresh(rows, "map", "map")
    for word, bitmap, at in zip(words, bitmaps, positions(key, bits), strict=True):
        side = F.broadcast(table.select(col("word").alias(word), col("map").alias(bitmap)))
        out = out.join(side, F.bitmap_bucket_number(at) == col(word), "left")
        tests.append(_is_set(col(bitmap), at))
    return out.withColumn(flag, tests[0] & tests[1]).drop(*words, *bitmaps)


def _split(df: DataFrame, id_col: str, ids: DataFrame) -> tuple[DataFrame, DataFrame, str, str]:
    """(ids written, df with a flag, the flag, a free name): the flag is false only for rows whose id is not listed."""
    flag, name = fresh(df, "listed", "id")
    ids = written(ids.toDF(name), "ids")
    bits = filter_bits(ids.count())
    table = written(bitmap_table(ids.select(F.explode(F.array(*positions(col(name), bits))).alias("at"))), "ids-filter")
    return ids, flagged(df, col(id_col).cast("long"), table, flag, bits), flag, name


def matching(df: DataFrame, id_col: str, ids: DataFrame) -> DataFrame:
    """The rows of ``df`` whose id is among ``ids`` (one column of distinct longs). A filter is broadcast first, so rows
    that no listed id resembles never move."""
    ids, rows, flag, name = _split(df, id_col, ids)
    return rows.filter(col(flag)).join(ids, col(id_col) == col(name), "left_semi").drop(flag)


def without(df: DataFrame, id_col: str, ids: DataFrame) -> DataFrame:
    """The rows of ``df`` whose id is not among ``ids``, rows with a null id included; see :func:`matching`."""
    ids, rows, flag, name = _split(df, id_col, ids)
    stay = rows.filter(col(flag)).join(ids, col(id_col) == col(name), "left_anti")
    return rows.filter(~col(flag)).unionByName(stay).drop(flag)
