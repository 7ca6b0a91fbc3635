"""Operators around the methods: layouts, interval and as-of joins, reports, top-k, set algebra."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def wide_to_long(records: DataFrame, ids: list[str], attrs: list[str]) -> DataFrame:
    """One row for each attribute that is not blank."""
    return records.unpivot(ids, attrs, "attr", "value").where("value is not null and value <> ''")


def long_to_wide(long: DataFrame, ids: list[str]) -> DataFrame:
    return long.groupBy(*ids).agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("attr", "value")))).alias("values"))


def interval_join(left: DataFrame, right: DataFrame, keys: list[str], bin_width: int | None = None) -> DataFrame:
    """Rows whose closed intervals (b, e) and (b2, e2) meet. With bins, long lists of one key are split by time.

    A pair is kept in the bin in which it begins to meet, so bins repeat no pair.
    """
    meet = (F.col("b") <= F.col("e2")) & (F.col("b2") <= F.col("e"))
    if not bin_width:
        return left.join(right, keys).where(meet)
    bins = lambda df, b, e: df.withColumn("bin", F.explode(F.sequence(F.floor(F.col(b) / bin_width), F.floor(F.col(e) / bin_width))))
    met = bins(left, "b", "e").join(bins(right, "b2", "e2"), [*keys, "bin"]).where(meet)
    return met.where(F.floor(F.greatest("b", "b2") / bin_width) == F.col("bin")).drop("bin")


def as_of(left: DataFrame, right: DataFrame, keys: list[str], t: str, value: str, tolerance: int | None = None) -> DataFrame:
    """Adds the right side's last ``value`` at or before t, not older than ``tolerance``, to each left row: one sort, no pairs."""
    seen = F.when(F.col(value).isNotNull(), F.struct(F.col(t).alias("at"), F.col(value).alias("is")))
    both = left.select(*left.columns, F.lit(1).alias("_r"), F.lit(None).cast(right.select(seen.alias("x")).schema["x"].dataType).alias("_v"))
    other = right.select(*[F.col(c) if c in (*keys, t) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.lit(0).alias("_r"), seen.alias("_v"))
    w = Window.partitionBy(*keys).orderBy(t, "_r").rowsBetween(Window.unboundedPreceding, 0)
    last = both.unionByName(other).withColumn("_v", F.last("_v", ignorenulls=True).over(w)).where("_r = 1")
    near = F.lit(True) if tolerance is None else F.col(t) - F.col("_v.at") <= tolerance
    return last.withColumn(value, F.when(near, F.col("_v.is"))).drop("_r", "_v")


def semi(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    return left.join(right.select(*keys).distinct(), keys, "left_semi")


def anti(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    return left.join(right.select(*keys).distinct(), keys, "left_anti")


def _present(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    """Keys of either side with the sides that have them; nulls equal each other, as grouping has it."""
    sides = left.select(*keys, F.lit(1).alias("l"), F.lit(0).alias("r")).unionByName(right.select(*keys, F.lit(0).alias("l"), F.lit(1).alias("r")))
    return sides.groupBy(*keys).agg(F.max("l").alias("l"), F.max("r").alias("r"))


def intersection(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    """Distinct keys that both sides have, nulls included: one shuffle, both sides combined before it."""
    return _present(left, right, keys).where("l = 1 and r = 1").select(*keys)


def difference(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    """Distinct keys that only the left side has, nulls included."""
    return _present(left, right, keys).where("l = 1 and r = 0").select(*keys)


def top_k(df: DataFrame, keys: list[str], order: list[Column], k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("rank") <= k)


def rollup_report(df: DataFrame, dims: list[str], **aggs: Column) -> DataFrame:
    return df.rollup(*dims).agg(F.grouping_id().alias("level"), *[c.alias(n) for n, c in aggs.items()])


def with_majority(df: DataFrame, keys: list[str], column: str) -> DataFrame:
    """(keys, modes): all values tied for the highest count."""
    n = df.groupBy(*keys, column).agg(F.count("*").alias("n"))
    top = n.withColumn("r", F.rank().over(Window.partitionBy(*keys).orderBy(F.desc("n")))).where("r = 1")
    return top.groupBy(*keys).agg(F.sort_array(F.collect_set(column)).alias("modes"))
