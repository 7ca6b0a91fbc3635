"""Temporal sequences as rows (entity_id, attr, b, e, vals): closed intervals of integer instants, sorted value sets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

KEY = ["entity_id", "attr"]


def instant(c: Column, grain: str = "quarter", origin: int = 1995) -> Column:
    """Integer instant of a timestamp since the first of January of ``origin``."""
    years = F.year(c) - origin
    return {
        "year": years,
        "quarter": years * 4 + F.quarter(c) - 1,
        "month": years * 12 + F.month(c) - 1,
        "day": F.datediff(c, F.make_date(F.lit(origin), F.lit(1), F.lit(1))),
    }[grain].cast("int")


def _islands(segments: DataFrame, fill_gaps: bool = False) -> DataFrame:
    """Neighbouring segments with the same values become one; across a gap only with ``fill_gaps``."""
    w = Window.partitionBy(*KEY).orderBy("b")
    touching = F.lit(True) if fill_gaps else F.lag("e").over(w) + 1 == F.col("b")
    same = F.coalesce((F.lag("vals").over(w) == F.col("vals")) & touching, F.lit(False))
    runs = segments.withColumn("island", F.sum((~same).cast("int")).over(w))
    return runs.groupBy(*KEY, "island").agg(F.min("b").alias("b"), F.max("e").alias("e"), F.first("vals").alias("vals")).drop("island")


def canonical_sequences(facts: DataFrame, gap_policy: str = "keep") -> DataFrame:
    """Disjoint triples from (entity_id, attr, value, b, e), whose intervals may overlap.

    Instants without any value stay unknown; with ``gap_policy='fill'`` a gap between equal sets is closed.
    """
    facts = facts.where("value is not null and b <= e")
    cuts = facts.select(*KEY, F.explode(F.array("b", F.col("e") + 1)).alias("b")).distinct()
    pieces = cuts.withColumn("e", F.lead("b").over(Window.partitionBy(*KEY).orderBy("b")) - 1).where("e is not null")
    held = facts.select(*KEY, "value", F.col("b").alias("fb"), F.col("e").alias("fe"))
    segments = pieces.join(held, KEY).where("fb <= b and fe >= b").groupBy(*KEY, "b", "e").agg(F.sort_array(F.collect_set("value")).alias("vals"))
    return _islands(segments, gap_policy == "fill")


def carry_forward(facts: DataFrame, horizon: int | None = None) -> DataFrame:
    """Triples from (entity_id, attr, value, t): a set holds until the next observed one, the last until ``horizon``."""
    w = Window.partitionBy(*KEY).orderBy("t")
    sets = facts.where("value is not null").groupBy(*KEY, "t").agg(F.sort_array(F.collect_set("value")).alias("vals"))
    changes = sets.withColumn("same", F.coalesce(F.lag("vals").over(w) == F.col("vals"), F.lit(False))).where("not same")
    last = F.greatest("t", F.lit(horizon)) if horizon is not None else F.col("t")
    return changes.select(*KEY, F.col("t").alias("b"), F.coalesce(F.lead("t").over(w) - 1, last).cast("int").alias("e"), "vals")


def observed(facts: DataFrame) -> DataFrame:
    """Triples from dated facts that claim nothing between observations: neighbouring instants with equal sets join."""
    sets = facts.where("value is not null").groupBy(*KEY, F.col("t").alias("b")).agg(F.sort_array(F.collect_set("value")).alias("vals"))
    return _islands(sets.withColumn("e", F.col("b")))


def values_at(profiles: DataFrame, t: int) -> DataFrame:
    return profiles.where((F.col("b") <= t) & (F.col("e") >= t)).select(*KEY, "vals")


def intervals_of(profiles: DataFrame, value: str) -> DataFrame:
    return profiles.where(F.array_contains("vals", value)).select(*KEY, "b", "e")


def lifespan(profiles: DataFrame) -> DataFrame:
    return profiles.groupBy(*KEY).agg((F.max("e") - F.min("b") + 1).alias("lifespan"))


def max_lifespan(profiles: DataFrame) -> DataFrame:
    return lifespan(profiles).groupBy("attr").agg(F.max("lifespan").alias("max_lifespan"))


def completeness(profiles: DataFrame, b: int, e: int, attrs: list[str]) -> DataFrame:
    """Per entity whether every attribute covers [b, e]; an attribute without triples does not."""
    part = F.greatest(F.lit(0), F.least("e", F.lit(e)) - F.greatest("b", F.lit(b)) + 1)
    per = profiles.where(F.col("attr").isin(attrs)).groupBy(*KEY).agg(F.sum(part).alias("covered"))
    full = F.sum((F.col("covered") == e - b + 1).cast("int"))
    return per.groupBy("entity_id").agg((full == len(attrs)).alias("complete"), F.sum("covered").alias("covered"))


def gaps(profiles: DataFrame, b: int, e: int) -> DataFrame:
    """Missing sub-intervals of [b, e] of each sequence."""
    inner = profiles.where((F.col("e") >= b) & (F.col("b") <= e)).select(*KEY, "b", "e")
    ends = profiles.select(*KEY).distinct().select(*KEY, F.lit(e + 1).alias("b"), F.lit(e + 1).alias("e"))
    w = Window.partitionBy(*KEY).orderBy("b")
    start = F.coalesce(F.lag("e").over(w) + 1, F.lit(b))
    return inner.union(ends).select(*KEY, start.alias("gap_b"), (F.col("b") - 1).alias("gap_e")).where("gap_b <= gap_e")


def violations(profiles: DataFrame) -> DataFrame:
    """Triples that break the definition of a sequence, with the reason."""
    w = Window.partitionBy(*KEY).orderBy("b", "e")
    reason = (
        F.when(F.size("vals") <= 0, "empty").when(F.col("b") > F.col("e"), "reversed")
        .when(F.lead("b").over(w) <= F.col("e"), "overlap")
        .when((F.lead("vals").over(w) == F.col("vals")) & (F.lead("b").over(w) == F.col("e") + 1), "repeated")
    )
    return profiles.withColumn("reason", reason).where("reason is not null")


def to_facts(profiles: DataFrame) -> DataFrame:
    """(entity_id, attr, value, t), one row for each instant and value."""
    return profiles.select(*KEY, F.explode(F.sequence("b", "e")).alias("t"), "vals").select(*KEY, "t", F.explode("vals").alias("value"))


def clean_prefix(profiles: DataFrame, fraction: float) -> DataFrame:
    """The first part of every entity's lifespan, rounded up."""
    span = profiles.groupBy("entity_id").agg(F.min("b").alias("b0"), F.max("e").alias("e0"))
    end = F.col("b0") + F.ceil((F.col("e0") - F.col("b0") + 1) * fraction) - 1
    cut = profiles.join(span, "entity_id").withColumn("end", end.cast("int")).where("b <= end")
    return cut.select(*KEY, "b", F.least("e", "end").alias("e"), "vals")


def first_records(records: DataFrame, m: int = 5) -> DataFrame:
    """The first m records of each entity, or its first one if it has fewer than m. Columns entity_id, record_id, t."""
    w = Window.partitionBy("entity_id")
    ranked = records.withColumn("n", F.count("*").over(w)).withColumn("k", F.row_number().over(w.orderBy("t", "record_id")))
    return ranked.where((F.col("k") <= m) & (F.col("n") >= m) | (F.col("k") == 1)).drop("n", "k")


def resolve_overlaps(triples: DataFrame, single_valued: list[str]) -> DataFrame:
    """Disjoint triples of profiles with additions: columns entity_id, attr, b, e, vals, priority (higher wins).

    Set-valued attributes keep the union of what overlaps, single-valued ones the set of the highest priority.
    """
    cuts = triples.select(*KEY, F.explode(F.array("b", F.col("e") + 1)).alias("b")).distinct()
    pieces = cuts.withColumn("e", F.lead("b").over(Window.partitionBy(*KEY).orderBy("b")) - 1).where("e is not null")
    held = triples.select(*KEY, F.col("b").alias("tb"), F.col("e").alias("te"), "vals", "priority")
    over = pieces.join(held, KEY).where("tb <= b and te >= b").groupBy(*KEY, "b", "e").agg(
        F.max_by("vals", F.struct("priority", F.negative("tb"), F.array_join("vals", "|"))).alias("best"), F.sort_array(F.array_distinct(F.flatten(F.collect_list("vals")))).alias("all"),
    )
    vals = F.when(F.col("attr").isin(single_valued), F.col("best")).otherwise(F.col("all"))
    return _islands(over.select(*KEY, "b", "e", vals.alias("vals")))
