"""Joins that Spark has no operator for: by range and as of a time."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, at: str, lo: str, hi: str, width: float, keys: Sequence[str] = ()) -> DataFrame:
    """Rows with right.lo <= left.at <= right.hi (and equal keys): an equi-join on buckets of the given width.

    A right row goes to each bucket that its interval meets, so width should be near the usual length of an interval; rows of
    one bucket are what a task compares.
    """
    bucket = lambda c: F.floor(F.col(c) / F.lit(width))
    spread = right.where(F.col(lo) <= F.col(hi)).withColumn("_b", F.explode(F.sequence(bucket(lo), bucket(hi))))
    placed = left.withColumn("_b", bucket(at))
    return placed.join(spread, [*keys, "_b"]).where((F.col(at) >= F.col(lo)) & (F.col(at) <= F.col(hi))).drop("_b")


def as_of_join(left: DataFrame, right: DataFrame, key: str, left_at: str, right_at: str, columns: Sequence[str]) -> DataFrame:
    """left with columns of the last right row of the key at or before its time, null if there is none.

    One shuffle of both sides by key and one running window; of right rows at one time, the greatest by columns counts.
    """
    own = left.select(F.col(key).alias("_k"), F.col(left_at).alias("_t"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_l"), F.lit(None).cast(right.select(F.struct(*columns).alias("r")).schema["r"].dataType).alias("_r"))
    other = right.select(F.col(key).alias("_k"), F.col(right_at).alias("_t"), F.lit(0).alias("_side"), F.lit(None).cast(own.schema["_l"].dataType).alias("_l"), F.struct(*columns).alias("_r"))
    w = Window.partitionBy("_k").orderBy("_t", "_side", "_r").rowsBetween(Window.unboundedPreceding, 0)
    out = own.unionByName(other).withColumn("_r", F.last("_r", ignorenulls=True).over(w)).where("_side = 1")
    return out.select("_l.*", *[F.col(f"_r.{c}").alias(c) for c in columns])


def grouping_sets(df: DataFrame, sets: Sequence[Sequence[str]], *aggregates) -> DataFrame:
    """Aggregates over each of several sets of columns in one pass; columns outside a set are null."""
    every = list(dict.fromkeys(c for s in sets for c in s))
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in every]).agg(*aggregates)
