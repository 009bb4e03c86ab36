"""Relational operators beside the graph methods: as-of and range joins, salted joins, grouping and ranking helpers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, by: list[str], left_time: str, right_time: str, values: list[str]) -> DataFrame:
    """left with the values of the latest right row of the same key at or before left_time; ties by the values.

    Both sides are united and the last seen right row is carried forward: one sort, no range join."""
    a = left.select("*", F.col(left_time).alias("_t"), F.lit(1).alias("_side"), *[F.lit(None).cast(right.schema[v].dataType).alias(f"_v_{v}") for v in values])
    packed = F.struct(*values)
    b = right.select(*by, F.col(right_time).alias("_t"), F.lit(0).alias("_side"), packed.alias("_p"))
    b = b.groupBy(*by, "_t", "_side").agg(F.max("_p").alias("_p"))
    both = a.drop(*[f"_v_{v}" for v in values]).unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(*by).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    out = both.withColumn("_p", F.last("_p", ignorenulls=True).over(w)).where("_side = 1")
    return out.select(*left.columns, *[F.col(f"_p.{v}").alias(v) for v in values])


def range_join(left: DataFrame, right: DataFrame, by: list[str], left_at: str, low: str, high: str, width: float) -> DataFrame:
    """Rows with equal keys and low <= left_at <= high.

    Intervals are dealt to buckets of the given width, so it is an equi join on (keys, bucket)."""
    a = left.withColumn("_b", F.floor(F.col(left_at) / width))
    b = right.withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return a.join(b, [*by, "_b"]).where(F.col(left_at).between(F.col(low), F.col(high))).drop("_b")


def salted_join(large: DataFrame, small: DataFrame, on: str, salts: int = 16) -> DataFrame:
    """Inner join where a key may be hot on the large side: its rows are spread over salts, the small side is repeated for each.

    The repeated side is never broadcast: its size is estimated before the repetition."""
    a = large.withColumn("_salt", F.pmod(F.xxhash64(*large.columns), F.lit(salts)).cast("int"))
    b = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))).hint("merge")
    return a.join(b, [on, "_salt"]).drop("_salt")


def top_per_group(rows: DataFrame, by: list[str], order: list[Column], k: int, ties: bool = False) -> DataFrame:
    rank = (F.rank() if ties else F.row_number()).over(Window.partitionBy(*by).orderBy(*order))
    return rows.withColumn("rk", rank).where(F.col("rk") <= k)
