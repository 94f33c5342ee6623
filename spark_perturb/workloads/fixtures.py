"""Worked examples and published grids, as literal tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Fixed values of the worked examples: the ten-value table (its printed zeros are ones: the sizes say so), the printed
#: split of it, the caps; the eight domain sizes; the four shares; the caps of the balanced experiment.
TEN_VALUES = {1: 12, 2: 8, 3: 6, 4: 5, 5: 4, 6: 3, 7: 1, 8: 1, 9: 1, 10: 1}
PRINTED_SPLIT = ({1: 12, 2: 8, 3: 6, 4: 4, 5: 4, 6: 2}, {4: 1, 6: 1, 7: 1, 8: 1, 9: 1, 10: 1})
TEN_CAPS = (1 / 3, 2 / 3)
DOMAIN_SIZES = (77, 70, 50, 14, 9, 7, 6, 2)
LARGE_DOMAIN, COMPOUND = 15000, (77, 70)
FOUR_SHARES = (40, 30, 29, 1)
POST_LEVELS = (6, 5, 4, 3)


def ten_rows(spark: SparkSession) -> DataFrame:
    """(row_id, row_key, code): 42 rows."""
    rows = [(i, c) for i, c in enumerate(c for c, f in TEN_VALUES.items() for _ in range(f))]
    return spark.createDataFrame([(i, str(i), c) for i, c in rows], "row_id long, row_key string, code int")


def printed_split(spark: SparkSession) -> DataFrame:
    """(sub_id, code, cnt) of the printed split."""
    return spark.createDataFrame([(k, c, f) for k, part in enumerate(PRINTED_SPLIT) for c, f in part.items()], "sub_id int, code int, cnt long")


def blocks_table(spark: SparkSession, blocks: list[dict[int, int]]) -> DataFrame:
    return spark.createDataFrame([(b, c, f) for b, block in enumerate(blocks) for c, f in sorted(block.items())], "block int, code int, cnt long")
