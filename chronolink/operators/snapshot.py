"""The snapshot reading of phase I with one row an entity, so that only histories are shuffled, never records by attribute.

A history is (entity_id, held, said): ``held`` what was so and when, an array of (t, body), ``said`` the records, an array of
(record_id, source, t, body). A body is a struct with one nullable value an attribute. Results equal those of ``clustering``.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import freshness

MOST_SOURCES = 10_000  # sources whose delays go into the plan


def delay_distribution(histories: DataFrame, attrs: list[str]) -> DataFrame:
    """(source, attr, eta, n, p) as ``freshness.delay_distribution`` gives it: counted entity by entity, few rows are shuffled."""
    upto = lambda x, a: lambda last, y: F.when((y.t <= x.t) & (y.body[a] == x.body[a]), F.greatest(last, y.t)).otherwise(last)
    last = lambda x, a: F.aggregate("held", F.lit(None).cast("int"), upto(x, a))
    etas = lambda x: F.array(*[F.when(x.body[a].isNotNull(), x.t - last(x, a)) for a in attrs])
    rows = histories.select(F.inline(F.transform("said", lambda x: F.struct(x.source.alias("source"), etas(x).alias("etas")))))
    each = F.posexplode(F.col("etas"))
    n = rows.groupBy("source", "etas").agg(F.count("*").alias("k")).select("source", "k", each.alias("i", "eta")).where("eta is not null")
    n = n.groupBy("source", F.element_at(F.array(*[F.lit(a) for a in attrs]), F.col("i") + 1).alias("attr"), "eta").agg(F.sum("k").alias("n"))
    return n.withColumn("p", F.col("n") / F.sum("n").over(Window.partitionBy("source", "attr")))


def name_of(body: Column, attrs: list[str]) -> Column:
    return F.array_join(F.sort_array(F.array(*[F.concat_ws("=", F.lit(a), F.coalesce(body[a], F.lit(""))) for a in attrs])), ";")


@dataclass
class Snapshot:
    """Histories with the states of fresh records by whole body, (body, t_min, t_max), and the delays that pass the gate."""

    rows: DataFrame
    dist: DataFrame
    attrs: list[str]
    fresh: list[str]
    late: dict[str, Column]  # attr -> map of a source to its likely delays

    def stale(self, x: Column) -> Column:
        return ~x.source.isin(self.fresh)

    def captures(self, s: Column, x: Column, a: str) -> Column:
        """Whether a state captures an attribute of a stale record."""
        near = F.array_contains(F.try_element_at(self.late[a], x.source), F.greatest(x.t - s.t_max, F.lit(0)))
        return F.coalesce((x.t >= s.t_min) & (s.body[a] == x.body[a]) & near, F.lit(False))


def of(histories: DataFrame, dist: DataFrame, attrs: list[str], mu: float = 0.9, mu2: float = 0.2) -> Snapshot:
    """``dist`` should be settled. Of each source and attribute fewer than 1/``mu2`` delays pass the gate."""
    fresh = [r.source for r in freshness.fresh_sources(dist, mu).limit(MOST_SOURCES + 1).collect()]
    likely = dist.where(F.col("p") > mu2).groupBy("source", "attr").agg(F.collect_list(F.col("eta").cast("int")).alias("etas")).limit(MOST_SOURCES * len(attrs) + 1).collect()
    if len(fresh) > MOST_SOURCES or len(likely) > MOST_SOURCES * len(attrs):
        raise ValueError(f"over {MOST_SOURCES} sources: group them before states are formed")
    late = {}
    for a in attrs:
        pairs = [c for r in likely if r.attr == a for c in (F.lit(r.source), F.array(*[F.lit(x) for x in r.etas]))]
        late[a] = F.create_map(*pairs) if pairs else F.lit(None).cast("map<string,array<int>>")
    new = F.filter("said", lambda x: x.source.isin(fresh))
    span = lambda d, pick: pick(F.transform(F.filter("new", lambda x: x.body.eqNullSafe(d)), lambda x: x.t))
    state = lambda d: F.struct(d.alias("body"), span(d, F.array_min).alias("t_min"), span(d, F.array_max).alias("t_max"))
    rows = histories.withColumn("new", new).withColumn("states", F.transform(F.array_distinct(F.transform("new", lambda x: x.body)), state)).drop("new", "held")
    return Snapshot(rows, dist, attrs, fresh, late)


def signatures(s: Snapshot) -> DataFrame:
    """(entity_id, cluster, t_min, t_max, attr, vals)."""
    said = F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.array_compact(F.array(F.col("body")[a])).alias("vals")) for a in s.attrs]))
    rows = s.rows.select("entity_id", F.inline("states")).select("entity_id", name_of(F.col("body"), s.attrs).alias("cluster"), "t_min", "t_max", said.alias("x"))
    return rows.select("entity_id", "cluster", "t_min", "t_max", "x.*")


def _captured(s: Snapshot) -> DataFrame:
    """(entity_id, s, x, attrs): each state with each stale record of which it captures something."""
    took = lambda st, x: F.array_compact(F.array(*[F.when(s.captures(st, x, a), F.lit(a)) for a in s.attrs]))
    met = s.rows.select("entity_id", "said", F.explode("states").alias("s")).select("entity_id", "s", F.explode(F.filter("said", s.stale)).alias("x"))
    return met.select("entity_id", "s", "x", took(F.col("s"), F.col("x")).alias("attrs")).where("size(attrs) > 0")


def attach(s: Snapshot) -> DataFrame:
    """(entity_id, cluster, record_id, source, t, attr): stale records and the attributes that a fresh state captures."""
    rows = _captured(s).select("entity_id", name_of(F.col("s.body"), s.attrs).alias("cluster"), "x.record_id", "x.source", "x.t", "attrs")
    return rows.withColumn("attr", F.explode("attrs")).drop("attrs")


def residuals(s: Snapshot) -> DataFrame:
    """(entity_id, record_id, source, t, attr): attributes of stale records that no state captures."""
    free = lambda x, a: F.when(~F.exists("states", lambda st: s.captures(st, x, a)), F.lit(a))
    rows = s.rows.select("entity_id", "states", F.explode(F.filter("said", s.stale)).alias("x"))
    return rows.select("entity_id", "x.record_id", "x.source", "x.t", F.explode(F.array_compact(F.array(*[free(F.col("x"), a) for a in s.attrs]))).alias("attr"))


def members(s: Snapshot) -> DataFrame:
    """(entity_id, s, source, t): the records of each state, fresh and attached, a row each; ``s`` is the state."""
    def belongs(x: Column) -> Column:
        caught = reduce(or_, [s.captures(F.col("s"), x, a) for a in s.attrs])
        return F.when(s.stale(x), caught).otherwise(x.body.eqNullSafe(F.col("s.body")))

    met = s.rows.select("entity_id", "said", F.explode("states").alias("s"))
    return met.select("entity_id", "s", F.explode(F.filter("said", belongs)).alias("x")).select("entity_id", "s", "x.source", "x.t")


def confidence(s: Snapshot) -> DataFrame:
    """(entity_id, cluster, attr, conf): by source the mean chance of the members' delays, summed over sources."""
    late = F.greatest(F.col("t") - F.col("s.t_max"), F.lit(0)).alias("eta")
    chances = s.dist.groupBy("source", "eta").agg(F.map_from_entries(F.collect_list(F.struct("attr", "p"))).alias("ps"))
    chance = lambda a: F.coalesce(F.try_element_at("ps", F.lit(a)), F.lit(0.0))
    rows = members(s).select("entity_id", F.col("s.body").alias("body"), "source", late).join(F.broadcast(chances), ["source", "eta"], "left")
    per = rows.groupBy("entity_id", "body", "source").agg(*[F.avg(chance(a)).alias(f"m{i}") for i, a in enumerate(s.attrs)])
    out = per.groupBy("entity_id", "body").agg(*[F.sum(f"m{i}").alias(f"m{i}") for i in range(len(s.attrs))])
    said = F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(f"m{i}").alias("conf")) for i, a in enumerate(s.attrs)]))
    return out.select("entity_id", name_of(F.col("body"), s.attrs).alias("cluster"), said.alias("x")).select("entity_id", "cluster", "x.*")


def support(s: Snapshot) -> DataFrame:
    """(entity_id, cluster, conf): without freshness each source counts 1."""
    rows = members(s).groupBy("entity_id", F.col("s.body").alias("body")).agg(F.size(F.collect_set("source")).cast("double").alias("conf"))
    return rows.select("entity_id", name_of(F.col("body"), s.attrs).alias("cluster"), "conf")
