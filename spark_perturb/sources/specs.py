"""What is sensitive in a table, and the stand-in secrets of the given tables."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Lower edges of the 14 bins of the skewed stand-in.
VALUE14_EDGES = (16, 32, 48, 80, 110, 116, 123, 131, 140, 151, 165, 183, 213)


@dataclass(frozen=True)
class SecretSpec:
    """A table, its secret as an expression that gives a code, public columns as (name, expression), and the row's
    identity as a text expression. Expressions are SQL that Spark and DuckDB both read."""

    name: str
    table: str
    code: str
    public: tuple[tuple[str, str], ...]
    row_key: str

    def bind(self, df: DataFrame) -> DataFrame:
        """(row_key, public columns, code): only the columns that are used reach the scan."""
        return df.select(F.expr(self.row_key).alias("row_key"), *(F.expr(e).alias(n) for n, e in self.public), F.expr(self.code).cast("int").alias("code"))

    def sql(self) -> str:
        """:meth:`bind` as DuckDB text."""
        cols = "".join(f"{e} AS {n}, " for n, e in self.public)
        return f"SELECT {self.row_key} AS row_key, {cols}cast({self.code} AS int) AS code FROM {self.table}"

    @property
    def public_names(self) -> list[str]:
        return [n for n, _ in self.public]


_LINE_KEY = "concat_ws('|', cast(l_orderkey as string), cast(l_linenumber as string), cast(l_partkey as string), cast(l_suppkey as string), cast(cast(round(l_extendedprice * 100) as bigint) as string))"
_LINE_PUBLIC = (("l_returnflag", "l_returnflag"), ("l_linestatus", "l_linestatus"), ("l_linenumber", "cast(l_linenumber as int)"))
_EVENT_PUBLIC = (("event_type", "event_type"), ("user7", "cast(user_id % 7 as int)"), ("hour_band", "cast(floor(hour(ts) / 6) as int)"))
_EVENT_KEY = "cast(event_id as string)"

SPECS = {
    s.name: s
    for s in (
        SecretSpec("price50", "lineitem", "least(49, cast(floor(l_extendedprice / 2000) as int))", _LINE_PUBLIC, _LINE_KEY),
        SecretSpec("quantity50", "lineitem", "cast(l_quantity as int)", _LINE_PUBLIC, _LINE_KEY),
        SecretSpec("value50", "events", "least(49, cast(floor(value / 4) as int))", _EVENT_PUBLIC, _EVENT_KEY),
        SecretSpec("value3w", "events", "least(49, cast(floor(value / 3) as int))", _EVENT_PUBLIC, _EVENT_KEY),
        SecretSpec("value14", "events", " + ".join(f"case when value >= {e} then 1 else 0 end" for e in VALUE14_EDGES), _EVENT_PUBLIC, _EVENT_KEY),
        SecretSpec("priority", "orders", "cast(substring(o_orderpriority, 1, 1) as int)", (("o_orderstatus", "o_orderstatus"), ("o_year", "cast(year(o_orderdate) as int)")), "cast(o_orderkey as string)"),
    )
}


def planted(spec: SecretSpec, df: DataFrame, share: float, key: str = "plant") -> DataFrame:
    """:meth:`SecretSpec.bind` with one more public column that equals code div 10 for a digest-chosen ``share`` of
    rows and a digest mod 5 otherwise: dependence of known strength."""
    from spark_perturb.functions.digest import uniform

    rows = spec.bind(df)
    own = uniform(key, "own", F.col("row_key")) < share
    return rows.withColumn("planted", F.when(own, F.floor(F.col("code") / 10)).otherwise(F.floor(uniform(key, "any", F.col("row_key")) * 5)).cast("int"))


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_any(spark: SparkSession, path: str, fmt: str, schema: str, **options: str) -> DataFrame:
    """Microdata from csv, json, orc or parquet files with a declared schema."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def validate(df: DataFrame, spec: SecretSpec) -> DataFrame:
    """``df`` as it is, if every expression of the spec resolves on its schema; raises otherwise."""
    bound = spec.bind(df)
    if dict(bound.dtypes)["code"] != "int":
        raise TypeError(f"{spec.name}: the secret is not a code")
    return df


def with_null_policy(rows: DataFrame, policy: str = "error", null_code: int = -1) -> DataFrame:
    """Null secrets: ``error`` fails the job at the first, ``category`` makes them a value of their own, ``drop`` is not
    offered, as it would change counts in silence."""
    if policy == "category":
        return rows.withColumn("code", F.coalesce("code", F.lit(null_code)))
    if policy == "error":
        return rows.withColumn("code", F.coalesce("code", F.raise_error(F.lit("null secret")).cast("int")))
    raise ValueError(f"unknown null policy {policy}")


def condition(cond: dict[str, object]) -> Column:
    """A conjunction of equalities on public columns; None matches null."""
    out = F.lit(True)
    for name, value in cond.items():
        out = out & F.col(name).eqNullSafe(F.lit(value))
    return out


def with_public(spec: SecretSpec, *extra: tuple[str, str]) -> SecretSpec:
    return replace(spec, public=spec.public + extra)
