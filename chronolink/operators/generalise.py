"""What to do where values are rare or too specific: general probabilities, categories, ranges."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import timeline


def value_stats(profiles: DataFrame) -> DataFrame:
    """(attr, value, occurrences, entities)."""
    rows = profiles.select("entity_id", "attr", F.explode("vals").alias("value"))
    return rows.groupBy("attr", "value").agg(F.count("*").alias("occurrences"), F.countDistinct("entity_id").alias("entities"))


def rare_values(stats: DataFrame, min_freq: int = 5) -> DataFrame:
    return stats.where(F.col("occurrences") < min_freq).select("attr", "value")


def over_specific(stats: DataFrame, tau: float = 0.5) -> DataFrame:
    """Attributes with more distinct values by occurrences than ``tau``."""
    return stats.groupBy("attr").agg((F.count("*") / F.sum("occurrences")).alias("ratio")).where(F.col("ratio") > tau)


def apply_mapping(rows: DataFrame, taxonomy: DataFrame, column: str = "vals") -> DataFrame:
    """Value sets mapped to categories; values without one stay."""
    kept = [c for c in rows.columns if c != column]
    each = rows.select(*kept, F.explode(column).alias("value")).join(taxonomy, ["attr", "value"], "left")
    return each.groupBy(*kept).agg(F.sort_array(F.collect_set(F.coalesce("category", "value"))).alias(column))


def generalise(profiles: DataFrame, taxonomy: DataFrame) -> DataFrame:
    """Sequences over categories: neighbours that became equal are one triple."""
    return timeline._islands(apply_mapping(profiles, taxonomy))


def bucket(c: Column, edges: list[float], labels: list[str] | None = None) -> Column:
    """Label of the half-open range [edge, next edge) that holds a number; null stays null."""
    labels = labels or [f"band{k}" for k in range(len(edges) + 1)]
    out = F.when(c < edges[0], labels[0])
    for edge, label in zip(edges[1:], labels[1:], strict=False):
        out = out.when(c < edge, label)
    return out.when(c.isNotNull(), labels[len(edges)])
