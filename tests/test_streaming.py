"""Statistics kept on streams: several batches, late facts and repeats give what a batch over all rows gives."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from chronolink.operators import freshness, matching, timeline, transitions
from chronolink.sources.tables import drain
from chronolink.streaming import maintenance

FACTS = "entity_id long, attr string, value string, t int"
ROWS = [(1, "role", "A", 1), (1, "role", "B", 4), (2, "role", "A", 2), (1, "role", "C", 2), (2, "role", "B", 3), (2, "role", "C", 3), (1, "role", "B", 4), (1, "role", "A", 3)]


def _stream(spark, rows, schema, folder, batches=3):
    """Files of few rows, one a batch; later ones hold earlier instants."""
    for i in range(batches):
        spark.createDataFrame(rows[i::batches], schema).coalesce(1).write.mode("append").parquet(str(folder))
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(folder))


def test_transitions_of_late_and_repeated_facts(spark, tmp_path):
    got = transitions.counts_from_points(drain(maintenance.running_transitions(_stream(spark, ROWS, FACTS, tmp_path / "f")), "append", "t"))
    want = transitions.count_by_window(timeline.observed(spark.createDataFrame(ROWS, FACTS)))
    cols = ["attr", "dt", "v", "v2", "n"]
    assert {tuple(r) for r in got.select(cols).collect()} == {tuple(r) for r in want.select(cols).collect()} != set()


def test_delays_add_up_over_batches(spark, tmp_path):
    profiles = timeline.observed(spark.createDataFrame(ROWS, FACTS))
    schema = "entity_id long, record_id string, source string, attr string, value string, t int"
    recs = [(1, "r1", "s", "role", "A", 1), (1, "r2", "s", "role", "A", 5), (2, "r3", "s", "role", "B", 9), (2, "r4", "s", "role", "Z", 9), (2, "r5", "q", "role", "B", 1)]
    got = drain(maintenance.running_delays(_stream(spark, recs, schema, tmp_path / "d"), profiles), "complete", "d")
    assert {tuple(r) for r in got.select("source", "attr", "eta", "n").collect()} == {("s", "role", 0, 1), ("s", "role", 2, 1), ("s", "role", 6, 1)}


def test_windows_sessions_and_repeats(spark, tmp_path):
    at = lambda h, m=0: dt.datetime(2024, 1, 1, h, m)
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double"
    rows = [(1, at(0), 7, "view", 1.0), (2, at(0, 30), 7, "view", 2.0), (2, at(0, 30), 7, "view", 2.0), (3, at(5), 7, "buy", 4.0)]
    stream = lambda name: _stream(spark, rows, schema, tmp_path / name, 1)
    once = drain(maintenance.dedup(stream("a"), ["event_id"], "1 day"), "append", "a")
    assert sorted(r.event_id for r in once.collect()) == [1, 2, 3]
    wide = drain(maintenance.source_windows(stream("b"), "2 hours"), "complete", "b")
    assert {(r.event_type, r.n, r.total) for r in wide.collect()} == {("view", 3, 5.0), ("buy", 1, 4.0)}
    slid = drain(maintenance.source_windows(stream("c"), "2 hours", "1 hour"), "complete", "c")
    assert slid.agg(F.sum("n")).first()[0] == 8
    met = drain(maintenance.user_sessions(stream("d"), "1 hour"), "complete", "d")
    assert sorted(r.n for r in met.collect()) == [1, 3]


def test_fresh_sources_without_evidence(spark):
    dist = spark.createDataFrame([("a", "x", 0, 1.0), ("a", "y", 0, 1.0), ("b", "x", 0, 1.0)], "source string, attr string, eta int, p double")
    of = lambda **k: {r.source for r in freshness.fresh_sources(dist, **k).collect()}
    assert of() == {"a", "b"} and of(missing="stale", attrs=("x", "y")) == {"a"}


@pytest.mark.parametrize(("missing", "want"), [("zero", {1: 0.2, 2: 0.0}), ("skip", {1: 0.6, 2: 0.0})])
def test_score_of_missing_attributes(spark, missing, want):
    scores = spark.createDataFrame([(1, 1, "x", 1.2, 2)], "entity_id long, cluster_id int, attr string, s double, n long")
    sigs = spark.createDataFrame([(1, 1, "x", 1.0), (1, 1, "y", 1.0), (1, 2, "y", 1.0)], "entity_id long, cluster_id int, attr string, conf double")
    assert {r.cluster_id: round(r.score, 9) for r in matching.match_score(scores, sigs, 3, missing).collect()} == want
