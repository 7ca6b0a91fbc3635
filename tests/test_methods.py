"""Worked examples, invariants, and every query with SQL against its SQL on the smallest tables."""

import random
from fractions import Fraction

import compare
import pytest
from pyspark.sql import functions as F

from chronolink.functions.similarity import Likeness, jaro_winkler, record_similarity
from chronolink.operators import clustering, freshness, matching, metrics, relational, timeline, transitions
from chronolink.plans import pipeline, registry

SF = "/root/testdata/sf0.001"
TRIPLES = "entity_id long, attr string, b int, e int, vals array<string>"
FACTS = [(1, "org", "Org1", 2000, 2001), (1, "title", "Engineer", 2000, 2001), (1, "org", "Org2", 2000, 2002), (1, "title", "Engineer", 2000, 2002), (1, "org", "Org3", 2003, 2005), (1, "title", "Manager", 2003, 2005), (1, "org", "Org4", 2006, 2009), (1, "title", "Manager", 2006, 2009)]


@pytest.fixture(scope="module")
def profile(spark):
    return timeline.canonical_sequences(spark.createDataFrame(FACTS, "entity_id long, attr string, value string, b int, e int"))


@pytest.fixture(scope="module")
def titles(spark, profile):
    other = [(2, "title", 2000, 2001, ["Engineer"]), (2, "title", 2002, 2003, ["Analyst"]), (2, "title", 2004, 2005, ["Manager"])]
    return profile.where("attr = 'title'").unionByName(spark.createDataFrame(other, TRIPLES))


def test_sequences(profile):
    rows = {(r.attr, r.b, r.e, "|".join(r.vals)) for r in profile.collect()}
    assert rows == {("org", 2000, 2001, "Org1|Org2"), ("org", 2002, 2002, "Org2"), ("org", 2003, 2005, "Org3"), ("org", 2006, 2009, "Org4"), ("title", 2000, 2002, "Engineer"), ("title", 2003, 2009, "Manager")}
    assert timeline.violations(profile).count() == 0
    assert {r.attr: r.lifespan for r in timeline.lifespan(profile).collect()} == {"org": 10, "title": 10}
    assert [(r.gap_b, r.gap_e) for r in timeline.gaps(profile.where("attr = 'org'"), 2000, 2011).collect()] == [(2010, 2011)]


@pytest.mark.parametrize("strategy", ["window", "intervals", "array", "differences"])
def test_counts(titles, strategy):
    got = {(r.v, r.v2): r.n for r in transitions.count_transitions(titles, strategy).where("dt = 3").collect()}
    assert got == {("Engineer", "Manager"): 4, ("Manager", "Manager"): 4, ("Engineer", "Analyst"): 1, ("Analyst", "Manager"): 1}


def test_counts_agree_on_random_sequences(spark):
    rng, rows = random.Random(3), []
    for entity in range(60):
        t = 0
        for _ in range(rng.randint(1, 6)):
            t += rng.randint(0, 3)
            e = t + rng.randint(0, 4)
            rows.append((entity, "a", t, e, sorted(rng.sample("uvwxyz", rng.randint(1, 3)))))
            t = e + 1
    df = spark.createDataFrame(rows, TRIPLES)
    results = [{tuple(r) for r in transitions.count_transitions(df, k).select("dt", "v", "v2", "n").collect()} for k in ("window", "intervals", "array", "differences")]
    assert results[0] == results[1] == results[2] == results[3]


def test_unseen_cases(spark, titles):
    model = transitions.derive(transitions.count_transitions(titles), timeline.max_lifespan(titles))
    want = {("Engineer", "Manager"): Fraction(4, 5), ("Engineer", "Analyst"): Fraction(1, 5), ("Analyst", "Analyst"): 1, ("Engineer", "Engineer"): Fraction(1, 5), ("X", "Manager"): Fraction(9, 10), ("X", "Analyst"): Fraction(1, 10), ("X", "X"): Fraction(2, 5), ("X", "Y"): Fraction(11, 15)}
    probe = spark.createDataFrame([("title", 3, a, b) for a, b in want], "attr string, dt int, v string, v2 string")
    assert {(r.v, r.v2): round(r.p, 9) for r in transitions.lookup(probe, model).collect()} == {k: round(float(p), 9) for k, p in want.items()}
    q = spark.createDataFrame([(1, "title", 2000, 2002, ["Engineer"], 2004, 2004, ["Manager"]), (2, "title", 2000, 2002, ["Engineer"], 2003, 2004, ["Manager"])], "qid int, attr string, b int, e int, vals array<string>, b2 int, e2 int, vals2 array<string>")
    assert {r.qid: round(r.p, 9) for r in transitions.interval_probability(q, model).collect()} == {1: round(11 / 15, 9), 2: 0.6}


RECORDS = [("r1", 2001, "SrcG", {"org": ["Org1", "Org2"], "title": ["Engineer"]}), ("r2", 2002, "SrcG", {"title": ["Engineer"]}), ("r3", 2004, "SrcF", {"org": ["Org1", "Org2"], "title": ["Engineer"]}), ("r4", 2004, "SrcT", {"title": ["Manager"], "location": ["Chicago"]}), ("r5", 2011, "SrcG", {"org": ["Org4"], "title": ["Director"], "interests": ["Technology"]}), ("r6", 2011, "SrcG", {"org": ["Org4"], "title": ["IT Contractor"]}), ("r7", 2012, "SrcF", {"title": ["Engineer"], "location": ["Chicago"], "interests": ["Politics", "Sports"]}), ("r8", 2013, "SrcT", {"title": ["President"], "location": ["Chicago"]}), ("r9", 2013, "SrcG", {"org": ["Org5"], "title": ["President"], "interests": ["Technology"]})]


def test_delays(spark, profile):
    rows = [(1, r, s, t, a, v) for r, t, s, body in RECORDS for a, v in body.items()]
    df = spark.createDataFrame(rows, "entity_id long, record_id string, source string, t int, attr string, vals array<string>")
    got = {(r.record_id, r.attr, r.value): r.eta for r in freshness.delays(df, profile).collect()}
    assert got["r1", "title", "Engineer"] == got["r2", "title", "Engineer"] == got["r4", "title", "Manager"] == 0
    assert got["r3", "title", "Engineer"] == 2 and got["r7", "title", "Engineer"] == 10 and got["r3", "org", "Org1"] == 3 and got["r5", "org", "Org4"] == 2 and got["r9", "org", "Org5"] is None


def test_states():
    p = {("SrcG", a, 0): 1.0 for a in ("org", "title", "location", "interests")} | {("SrcT", a, 0): x for a, x in (("title", 0.8), ("org", 0.8), ("location", 1.0), ("interests", 1.0))}
    p |= {("SrcF", "location", 0): 1.0, ("SrcF", "interests", 0): 1.0, ("SrcF", "title", 2): 0.5, ("SrcF", "title", 10): 0.5, ("SrcF", "org", 2): 0.7, ("SrcF", "org", 10): 0.5}
    bodies = sorted(((t, r, s, {a: frozenset(v) for a, v in body.items()}) for r, t, s, body in RECORDS), key=lambda x: x[:3])
    states = clustering.build_states(bodies, {"SrcG", "SrcT"}, p)
    members = {frozenset(r for r, _, _ in c.members): conf for c, conf in states}
    assert set(members) == {frozenset(x.split()) for x in ("r1 r2 r3 r7", "r4", "r5", "r6", "r8 r9", "r7")}
    five = members[frozenset({"r8", "r9"})]
    assert {a: round(x, 9) for a, x in five.items()} == {"org": 1.8, "title": 1.8, "location": 2.0, "interests": 2.0}
    assert {a: round(x, 9) for a, x in members[frozenset({"r4"})].items()} == {"title": 0.8, "location": 1.0}
    first = next(c for c, _ in states if len(c.members) == 4)
    assert (min(first.t), max(first.t)) == (2001, 2002)


def test_conflicts_are_pruned():
    states = {3: (2011, 2011, {"title": (("Director",), 1.0)}), 4: (2011, 2011, {"title": (("IT Contractor",), 1.0)}), 5: (2013, 2013, {"title": (("President",), 1.8)})}
    scores = {(3, "title"): (0.9, 1), (4, "title"): (0.5, 1), (5, "title"): (0.3, 1)}
    links = {(3, 5, "title"): 0.4, (3, 4, "title"): 0.0, (5, 3, "title"): 0.1, (5, 4, "title"): 0.1, (4, 5, "title"): 0.1}
    got = matching.greedy(states, scores, links, 1, 0.0, {"title"})
    assert [c for c, _ in got] == [3, 5] and got == matching.greedy(states, scores, links, 1, 0.0, {"title"}, incremental=False)


def test_strategies_agree(spark):
    a, b, c = (registry.QUERIES[k](spark, SF).collect() for k in ("augment_grouped", "augment_rounds", "augment_lazy"))
    assert a and {tuple(r) for r in a} == {tuple(r) for r in b} == {tuple(r) for r in c}


def test_a_large_model_is_left_to_joins(spark, monkeypatch):
    few = registry.QUERIES["augment_lazy"](spark, SF).collect()
    monkeypatch.setattr(matching, "MODEL_ROWS", 10)
    assert {tuple(r) for r in few} == {tuple(r) for r in registry.QUERIES["augment_lazy"](spark, SF).collect()}


def test_likeness():
    like = Likeness("text", [("a", frozenset({"x", "common"})), ("a", frozenset({"y", "common"})), ("a", frozenset({"common"}))])
    assert like("a", frozenset({"manager"}), frozenset({"manger"})) == jaro_winkler("manager", "manger") > 0.95
    assert like("a", frozenset({"manager"}), frozenset({"manger", "clerk"})) == jaro_winkler("manager", "manger")
    rare, common = (like("a", frozenset({v, "p"}), frozenset({v, "q"})) for v in ("x", "common"))
    assert 0 < common < rare < 1 and Likeness()("a", frozenset("pq"), frozenset("pr")) == 1 / 3


def test_transitions_beat_recurrence(spark):
    """On careers, whose values follow one another, one linker does better with the transition model at the same threshold."""
    rows = {(r.model, r.theta): r for r in pipeline.linker_curve(pipeline.setting(spark, SF, pipeline.CAREERS), pipeline.CAREERS, (0.3, 0.35)).collect()}
    for theta in (0.3, 0.35):
        a, b = rows["transition", theta], rows["recurrence", theta]
        assert a.precision > b.precision and a.recall > b.recall


def test_states_by_name_are_those_of_each_target(spark):
    """Forming states once for a name gives each target what its own records would."""
    s = pipeline.setting(spark, SF)
    shared = pipeline.states_of(s)
    own = clustering.generate(s.candidates, s.dist)
    for a, b in ((shared.members, own.members), (shared.signatures, own.signatures)):
        cols = sorted(a.columns)
        seen = [sorted(str([x[c] if not isinstance(x[c], float) else round(x[c], 9) for c in cols]) for x in df.collect()) for df in (a, b)]
        assert seen[0] == seen[1] != []


def test_jaro_winkler():
    assert [round(jaro_winkler(*x), 6) for x in (("martha", "marhta"), ("manager", "marketing"), ("dixon", "dicksonx"))] == [0.961111, 0.587302, 0.813333]


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_against_sql(spark, name):
    assert compare.spark_rows(registry.QUERIES[name](spark, SF)) == compare.sql_rows(registry.ORACLES[name], SF)


def test_surrounding_operators(spark):
    left = spark.createDataFrame([(1, 5), (1, 9), (2, 5)], "k int, t int")
    right = spark.createDataFrame([(1, 4, "a"), (1, 6, None), (2, 6, "b")], "k int, t int, v string")
    found = lambda tol: {(r.k, r.t): r.v for r in relational.as_of(left, right, ["k"], "t", "v", tol).collect()}
    assert found(None) == {(1, 5): "a", (1, 9): "a", (2, 5): None}
    assert found(2) == {(1, 5): "a", (1, 9): None, (2, 5): None}
    a = spark.createDataFrame([(1,), (1,), (None,), (2,)], "k int")
    b = spark.createDataFrame([(None,), (2,), (3,)], "k int")
    assert {r.k for r in relational.intersection(a, b, ["k"]).collect()} == {None, 2}
    assert [r.k for r in relational.difference(a, b, ["k"]).collect()] == [1]


def test_nearest_table(spark):
    counts = spark.createDataFrame([("title", 1, "A", "B", 3), ("title", 5, "A", "B", 1)], "attr string, dt int, v string, v2 string, n long")
    model = transitions.derive(counts, spark.createDataFrame([("title", 6)], "attr string, max_lifespan int"))
    asked = spark.createDataFrame([("title", 3, "A", "B")], "attr string, dt int, v string, v2 string")
    assert [transitions.lookup(asked, model, empty=x).first().p for x in ("zero", "nearest")] == [0.0, 1.0]


def test_anew_agrees_with_incremental(spark):
    rows = [{tuple(r) for r in registry.QUERIES[n](spark, SF).collect()} for n in ("augment_grouped", "augment_anew")]
    assert rows[0] == rows[1] != set()


@pytest.mark.parametrize("name", ["fresh_signatures", "cluster_confidence", "stale_attach_snapshot", "stale_residuals", "support_confidence"])
def test_snapshot_shuffles_histories_alone(spark, name):
    """Lines by order, then whole histories by entity; before, each plan had 30 to 98 exchanges."""
    plan = registry.QUERIES[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") <= 3 and "Expand" not in plan


@pytest.mark.parametrize("config", [pipeline.Config(), pipeline.CAREERS])
def test_names_give_what_targets_give(spark, config):
    """States, merging and counts of links within names equal those of every target by itself, where each target had all its records."""
    s, by_name = pipeline.setting(spark, SF, config), pipeline.name_setting(spark, SF, config)
    states = pipeline.name_states(by_name, config)
    want = pipeline.full(s, config)
    plain = lambda df: sorted((r.entity_id, r.round, r.cluster_id, round(r.score, 9)) for r in df.collect())
    assert plain(pipeline.name_log(by_name, config, states)) == plain(want.log) != []
    counted = lambda df: sorted((r.entity_id, r.hit, r.found, r.wanted) for r in df.collect())
    assert counted(pipeline.name_counts(by_name, config, states)) == counted(metrics.overlap_counts(want.matched, s.truth, ["entity_id", "record_id"])) != []


def test_sets_are_the_members_of_states():
    """Equal stale records met once give each state the members that every record by itself gives it."""
    rng = random.Random(5)
    bodies = sorted(((rng.randint(0, 9), f"r{i}", rng.choice("abc"), {x: frozenset(rng.sample("uvw", rng.randint(1, 2))) for x in rng.sample(["p", "q", "s"], rng.randint(1, 3))}) for i in range(300)), key=lambda r: r[:3])
    p = {(source, attr, eta): rng.random() / 2 for source in "abc" for attr in "pqs" for eta in range(4)}
    for kind in ("exact", "text"):
        want = clustering.build_states(bodies, {"a"}, p, theta=0.5, similarity=kind)
        got, sets = clustering.build_sets(bodies, {"a"}, p, theta=0.5, similarity=kind)
        members = {c.number: sorted(rid for belongs, ids in sets.items() if c.number in belongs for rid in ids) for c, _ in got}
        assert members == {c.number: sorted(rid for rid, _, _ in c.members) for c, _ in want}
        assert [(c.number, c.signature, min(c.t), max(c.t), {a: round(x, 9) for a, x in conf.items()}) for c, conf in got] == [(c.number, c.signature, min(c.t), max(c.t), {a: round(x, 9) for a, x in conf.items()}) for c, conf in want]


def test_pairs_of_records_are_not_shuffled(spark):
    """Copies of a record are compared once, and each of their pairs is still listed; pairs are not aggregated."""
    rows = [("n", i, "p", ["u"] if i % 3 else ["u", "v"]) for i in range(9)] + [("n", i, "q", [str(i % 2)]) for i in range(8)] + [("m", 20, "z", ["u"]), ("m", 21, "y", ["u"])]
    df = spark.createDataFrame(rows, "name string, id long, attr string, vals array<string>")
    said = {}
    for _, i, a, v in rows[:-2]:
        said.setdefault(i, {})[a] = set(v)
    sims = {(a, b): [len(x[k] & y[k]) / len(x[k] | y[k]) for k in x.keys() & y.keys()] for a, x in said.items() for b, y in said.items()}
    for agree, pick in (("min", min), ("mean", lambda v: sum(v) / len(v))):
        out = record_similarity(df, df, agree)
        got = {(r.a, r.b): round(r.similarity, 9) for r in out.where("a < 20 and b < 20").collect()}
        assert got == {k: round(pick(v), 9) for k, v in sims.items()}
        assert "Aggregate" not in out._jdf.queryExecution().executedPlan().toString()


def test_threshold_curve_counts_as_the_method_does(spark, monkeypatch):
    """Each threshold's counts are those of the whole method at it, and no query of links alone takes records target by target."""
    monkeypatch.setattr(pipeline, "setting", None)
    s = pipeline.name_setting(spark, SF)
    got = {r.lam: (r.found, r.hit, r.wanted) for r in registry.QUERIES["threshold_curve"](spark, SF).collect()}
    states = pipeline.name_states(s)
    for lam in (0.1, 0.25, 0.4):
        c = pipeline.Config(lam=lam)
        n = pipeline.name_counts(s, c, states).groupBy().sum("found", "hit", "wanted").first()
        assert got[lam] == tuple(n)
    assert [r.pruning for r in registry.QUERIES["pruning_ablation"](spark, SF).collect()] == ["profile", "merged", "none"]
    assert {r.model for r in registry.QUERIES["model_ablation"](spark, SF).collect()} == {"literal", "rare_fallback", "categories"}
