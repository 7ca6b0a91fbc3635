"""Keeping the methods' statistics up to date on streams."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState


def _timed(stream: DataFrame, late: str) -> DataFrame:
    """The stream with a watermark on ``ts``; one without zone is read in the session's."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def source_windows(stream: DataFrame, size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Events by type in tumbling or sliding windows of ``ts``."""
    return _timed(stream, late).groupBy(F.window("ts", size, slide), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def user_sessions(stream: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    return _timed(stream, late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def dedup(stream: DataFrame, keys: list[str], late: str = "1 hour") -> DataFrame:
    return _timed(stream, late).dropDuplicatesWithinWatermark(keys)


def running_delays(stream: DataFrame, profiles: DataFrame) -> DataFrame:
    """Counts by (source, attr, eta) of matched records (entity_id, record_id, source, attr, value, t) against static profiles.

    The join takes the value's sequence as one array, so that the last time it held is found without a second aggregate.
    """
    held = profiles.select("entity_id", "attr", "b", "e", F.explode("vals").alias("value")).groupBy("entity_id", "attr", "value").agg(F.collect_list(F.struct("b", "e")).alias("spans"))
    met = stream.join(held, ["entity_id", "attr", "value"])
    past = F.filter("spans", lambda s: s["b"] <= F.col("t"))
    eta = F.col("t") - F.array_max(F.transform(past, lambda s: F.least(s["e"], F.col("t"))))
    return met.select("source", "attr", eta.alias("eta")).where("eta is not null").groupBy("source", "attr", "eta").agg(F.count("*").alias("n"))


POINTS = "attr string, v string, v2 string, at int, s long"


def running_transitions(stream: DataFrame) -> DataFrame:
    """Signed points (see transitions.difference_points) of facts (entity_id, attr, value, t) as they arrive, one instant a fact.

    The state of an entity's attribute is its facts; a new fact meets all earlier and later ones, so late facts count
    just as punctual ones do. Points are additive: their sums are the counts of all facts so far.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        ts, vs = (list(x) for x in state.get) if state.exists else ([], [])
        known, rows = set(zip(ts, vs, strict=True)), []
        for pdf in batches:
            for t, v in zip(pdf.t, pdf.value, strict=True):
                if (t, v) in known:
                    continue
                for t2, v2 in known:
                    if t2 != t:
                        d, a, b = (t2 - t, v, v2) if t2 > t else (t - t2, v2, v)
                        rows += [(key[1], a, b, int(d), 1), (key[1], a, b, int(d) + 1, -2), (key[1], a, b, int(d) + 2, 1)]
                known.add((t, v))
        ts, vs = (list(x) for x in zip(*sorted(known), strict=True))
        state.update(([int(t) for t in ts], vs))
        yield pd.DataFrame(rows, columns=["attr", "v", "v2", "at", "s"])

    return stream.groupBy("entity_id", "attr").applyInPandasWithState(step, POINTS, "ts array<int>, vs array<string>", "append", "NoTimeout")
