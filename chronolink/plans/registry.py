"""Every method as a query on the given tables, with DuckDB SQL written from the definitions where SQL can say it.

A spec names the columns of a result and their kinds: l long, d double (rounded to 6 digits), s string, a value set (joined by |),
b boolean. Both sides are cast by it.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import similarity, tables
from ..operators import baselines, clustering, freshness, generalise, matching, metrics, relational, snapshot, timeline, transitions
from ..sources.tables import drain, load_parts, read_table, save_parts, settle, shared_folder, stream_table, tidy
from ..streaming import maintenance
from . import pipeline
from . import workloads as w

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

# --- SQL building blocks, by definition ---------------------------------------------------------------------------

ORDERS = """ords AS (SELECT o_orderkey, o_custkey AS entity_id, CAST((year(o_orderdate)-1995)*4+quarter(o_orderdate)-1 AS INT) AS t, o_orderpriority AS priority, o_orderstatus AS status,
  CASE WHEN o_totalprice<60000 THEN 'band0' WHEN o_totalprice<120000 THEN 'band1' WHEN o_totalprice<180000 THEN 'band2' WHEN o_totalprice<240000 THEN 'band3' ELSE 'band4' END AS priceband FROM orders),
olong AS (SELECT o_orderkey, entity_id, t, 'priority' AS attr, priority AS value FROM ords UNION ALL SELECT o_orderkey, entity_id, t, 'status', status FROM ords UNION ALL SELECT o_orderkey, entity_id, t, 'priceband', priceband FROM ords)"""
FACTS = ORDERS + ", facts AS (SELECT entity_id, attr, value, t FROM olong)"
FACTS_ALL = ORDERS + """, facts AS (SELECT entity_id, attr, value, t FROM olong UNION ALL SELECT o.entity_id, 'snation', n_name, o.t FROM lineitem JOIN ords o ON l_orderkey=o.o_orderkey JOIN supplier ON l_suppkey=s_suppkey JOIN nation ON s_nationkey=n_nationkey)"""
SETS = """, sets AS (SELECT entity_id, attr, t, list_sort(list(DISTINCT value)) AS vals FROM facts GROUP BY ALL)"""
CARRY = SETS + """, chg AS (SELECT * FROM (SELECT *, lag(vals) OVER (PARTITION BY entity_id, attr ORDER BY t) AS pv FROM sets) WHERE pv IS DISTINCT FROM vals),
prof AS (SELECT entity_id, attr, t AS b, coalesce(lead(t) OVER (PARTITION BY entity_id, attr ORDER BY t)-1, greatest(t, 27)) AS e, vals FROM chg)"""
OBSERVED = SETS + """, isl AS (SELECT *, sum(CASE WHEN pv IS NOT DISTINCT FROM vals AND pt+1=t THEN 0 ELSE 1 END) OVER (PARTITION BY entity_id, attr ORDER BY t) AS g FROM (SELECT *, lag(vals) OVER (PARTITION BY entity_id, attr ORDER BY t) AS pv, lag(t) OVER (PARTITION BY entity_id, attr ORDER BY t) AS pt FROM sets)),
prof AS (SELECT entity_id, attr, min(t) AS b, max(t) AS e, any_value(vals) AS vals FROM isl GROUP BY entity_id, attr, g)"""
INSTANTS = """, pv AS (SELECT entity_id, attr, t, unnest(vals) AS value FROM (SELECT entity_id, attr, unnest(range(b, e+1)) AS t, vals FROM prof))"""
COUNTS = """, cnt AS (SELECT x.attr, y.t-x.t AS dt, x.value AS v, y.value AS v2, count(*) AS n FROM pv x JOIN pv y ON x.entity_id=y.entity_id AND x.attr=y.attr AND y.t>x.t GROUP BY ALL)"""
MODEL = """, rown AS (SELECT attr, dt, v, sum(n) AS row_n FROM cnt GROUP BY ALL), pairs AS (SELECT c.*, c.n/r.row_n AS p FROM cnt c JOIN rown r USING (attr, dt, v)),
tot AS (SELECT attr, dt, sum(n) AS total_n, coalesce(sum(n) FILTER (v=v2),0) AS diag_n, coalesce(sum(n) FILTER (v<>v2),0) AS off_n, coalesce(sum(p*n) FILTER (v<>v2),0) AS e_off FROM pairs GROUP BY ALL),
colp AS (SELECT c.attr, c.dt, c.v2, sum(c.n) AS col_n, sum(c.n)/any_value(t.total_n) AS p_prior FROM cnt c JOIN tot t USING (attr, dt) GROUP BY ALL),
rowp AS (SELECT attr, dt, v, min(p) AS min_p FROM pairs GROUP BY ALL),
bounds AS (SELECT attr, max(life) AS l FROM (SELECT entity_id, attr, max(e)-min(b)+1 AS life FROM prof GROUP BY ALL) GROUP BY ALL)"""
RECORDS = """, rec AS (SELECT concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey, strftime(l_shipdate, '%Y-%m-%d')) AS record_id, CASE WHEN l_linenumber<=3 THEN 'registry' WHEN l_linenumber<=5 THEN 'network' ELSE 'feed' END AS source,
  o.entity_id, CAST(o.t + CASE WHEN l_linenumber<=3 THEN 0 WHEN l_linenumber<=5 THEN CASE WHEN l_partkey%7=0 THEN 4 ELSE 0 END ELSE CASE WHEN l_partkey%4=0 THEN 0 ELSE 2+l_partkey%4 END END AS INT) AS t, o.attr, o.value
  FROM lineitem JOIN olong o ON l_orderkey=o.o_orderkey)"""
DELAYS = """, dly AS (SELECT r.entity_id, r.record_id, r.source, r.attr, r.value, r.t, r.t - max(CASE WHEN p.e IS NOT NULL THEN least(p.e, r.t) END) AS eta FROM rec r LEFT JOIN prof p ON p.entity_id=r.entity_id AND p.attr=r.attr AND list_contains(p.vals, r.value) AND p.b<=r.t GROUP BY r.entity_id, r.record_id, r.source, r.attr, r.value, r.t),
dist AS (SELECT source, attr, eta, count(*) AS n, count(*)/sum(count(*)) OVER (PARTITION BY source, attr) AS p FROM dly WHERE eta IS NOT NULL GROUP BY source, attr, eta)"""
TRAIN = "prof AS (SELECT * FROM prof0 WHERE entity_id%2=0)"


def _look(p: str, dt: str, v: str, v2: str, attr: str) -> str:
    """A probability by scalar subqueries, the rules in order."""
    k = f"least({dt}, (SELECT l FROM bounds z WHERE z.attr={attr})-1)"
    one = lambda table, col, cond: f"(SELECT {col} FROM {table} z WHERE z.attr={attr} AND z.dt={k}{cond})"
    return f"CASE WHEN {dt}=0 THEN 1.0 ELSE coalesce({one('pairs', 'p', f' AND z.v={v} AND z.v2={v2}')}, {one('rowp', 'min_p', f' AND z.v={v}')}, {one('colp', 'p_prior', f' AND z.v2={v2}')}, CASE WHEN {v}={v2} THEN {one('tot', 'diag_n/total_n', '')} ELSE {one('tot', 'CASE WHEN off_n>0 THEN e_off/off_n ELSE 0 END', '')} END, 0.0) END AS {p}"


_KIND = {"l": ("long", "BIGINT"), "d": ("double", "DOUBLE"), "s": ("string", "VARCHAR"), "b": ("boolean", "BOOLEAN")}


def query(name: str, spec: str, sql: str | None = None):
    cols = [x.split(":") for x in spec.split()]

    def spark_col(c: str, k: str):
        if k == "a":
            return F.array_join(c, "|").alias(c)
        x = F.col(c).cast(_KIND[k][0])
        return (F.round(x, 6) if k == "d" else x).alias(c)

    def sql_col(c: str, k: str) -> str:
        if k == "a":
            return f"array_to_string({c}, '|') AS {c}"
        return f"round(CAST({c} AS DOUBLE), 6) AS {c}" if k == "d" else f"CAST({c} AS {_KIND[k][1]}) AS {c}"

    def wrap(f):
        QUERIES[name] = lambda spark, sf: f(spark, sf).select(*[spark_col(*c) for c in cols])
        if sql:
            ORACLES[name] = f"SELECT {', '.join(sql_col(*c) for c in cols)} FROM ({sql}) q"
        return f

    return wrap


# --- timeline -------------------------------------------------------------------------------------------------------

SEQ = "entity_id:l attr:s b:l e:l vals:a"
query("profile_sequences", SEQ, f"WITH {FACTS_ALL}{CARRY} SELECT * FROM prof")(lambda s, sf: w.profiles(s, sf))
query("observed_sequences", SEQ, f"WITH {FACTS}{OBSERVED} SELECT * FROM prof")(lambda s, sf: w.observed_profiles(s, sf))
query("values_at", "entity_id:l attr:s vals:a", f"WITH {FACTS_ALL}{CARRY} SELECT * FROM prof WHERE b<=12 AND e>=12")(lambda s, sf: timeline.values_at(w.profiles(s, sf), 12))
query("intervals_of", "entity_id:l attr:s b:l e:l", f"WITH {FACTS_ALL}{CARRY} SELECT * FROM prof WHERE list_contains(vals, '1-URGENT')")(lambda s, sf: timeline.intervals_of(w.profiles(s, sf), "1-URGENT"))
query("lifespan", "entity_id:l attr:s lifespan:l", f"WITH {FACTS}{OBSERVED} SELECT entity_id, attr, max(e)-min(b)+1 AS lifespan FROM prof GROUP BY ALL")(lambda s, sf: timeline.lifespan(w.observed_profiles(s, sf)))
query("max_lifespan", "attr:s max_lifespan:l", f"WITH {FACTS}{OBSERVED} SELECT attr, max(l) AS max_lifespan FROM (SELECT entity_id, attr, max(e)-min(b)+1 AS l FROM prof GROUP BY ALL) GROUP BY attr")(lambda s, sf: timeline.max_lifespan(w.observed_profiles(s, sf)))
query("completeness", "entity_id:l complete:b covered:l", f"WITH {FACTS}{CARRY}{INSTANTS}, c AS (SELECT entity_id, attr, count(DISTINCT t) AS k FROM pv WHERE t BETWEEN 8 AND 27 GROUP BY ALL), every AS (SELECT DISTINCT entity_id, attr FROM prof) SELECT entity_id, sum(CASE WHEN coalesce(k,0)=20 THEN 1 ELSE 0 END)=3 AS complete, sum(coalesce(k,0)) AS covered FROM every LEFT JOIN c USING (entity_id, attr) GROUP BY entity_id")(lambda s, sf: timeline.completeness(w.profiles(s, sf, False), 8, 27, w.ATTRS))
query("profile_gaps", "entity_id:l attr:s gap_b:l gap_e:l", f"WITH {FACTS}{OBSERVED}, h AS (SELECT entity_id, attr, unnest(range(b, e+1)) AS t FROM prof), every AS (SELECT entity_id, attr, unnest(range(0, 28)) AS t FROM (SELECT DISTINCT entity_id, attr FROM prof)), miss AS (SELECT * FROM every WHERE NOT EXISTS (SELECT 1 FROM h WHERE h.entity_id=every.entity_id AND h.attr=every.attr AND h.t=every.t)), g AS (SELECT *, t - row_number() OVER (PARTITION BY entity_id, attr ORDER BY t) AS k FROM miss) SELECT entity_id, attr, min(t) AS gap_b, max(t) AS gap_e FROM g GROUP BY entity_id, attr, k")(lambda s, sf: timeline.gaps(w.observed_profiles(s, sf), 0, 27))
query("clean_prefix", SEQ, f"WITH {FACTS}{OBSERVED}, sp AS (SELECT entity_id, min(b) AS b0, max(e) AS e0 FROM prof GROUP BY ALL) SELECT p.entity_id, attr, b, least(e, b0+ceil((e0-b0+1)*0.3)-1) AS e, vals FROM prof p JOIN sp USING (entity_id) WHERE b <= b0+ceil((e0-b0+1)*0.3)-1")(lambda s, sf: timeline.clean_prefix(w.observed_profiles(s, sf), 0.3))
_BROKEN = ("CASE entity_id % 4 WHEN 0 THEN e + 1 WHEN 1 THEN b - 1 ELSE e END AS e", "CASE WHEN entity_id % 4 = 2 THEN {none} ELSE vals END AS vals")
query("sequence_violations", "entity_id:l attr:s b:l reason:s", f"""WITH {FACTS_ALL}{CARRY}, broken AS (SELECT entity_id, attr, b, {_BROKEN[0]}, {_BROKEN[1].format(none="[]")} FROM prof),
nxt AS (SELECT *, lead(b) OVER k AS nb, lead(vals) OVER k AS nv FROM broken WINDOW k AS (PARTITION BY entity_id, attr ORDER BY b, e)),
r AS (SELECT entity_id, attr, b, CASE WHEN len(vals)=0 THEN 'empty' WHEN b>e THEN 'reversed' WHEN nb<=e THEN 'overlap' WHEN nv=vals AND nb=e+1 THEN 'repeated' END AS reason FROM nxt) SELECT * FROM r WHERE reason IS NOT NULL""")(
    lambda s, sf: timeline.violations(w.profiles(s, sf).selectExpr("entity_id", "attr", "b", _BROKEN[0], _BROKEN[1].format(none="cast(array() as array<string>)")))
)


@query("canonical_from_intervals", SEQ, f"WITH {FACTS}, iv AS (SELECT entity_id, attr, value, t AS b, t+3 AS e FROM facts), i AS (SELECT DISTINCT entity_id, attr, value, unnest(range(b, e+1)) AS t FROM iv), sets AS (SELECT entity_id, attr, t, list_sort(list(DISTINCT value)) AS vals FROM i GROUP BY ALL)" + OBSERVED.removeprefix(SETS) + " SELECT * FROM prof")
def _canonical(s, sf):
    return timeline.canonical_sequences(w.facts(s, sf, False).select("entity_id", "attr", "value", F.col("t").alias("b"), (F.col("t") + 3).alias("e")))


@query("first_records", "entity_id:l record_id:l t:l", f"WITH {ORDERS}, r AS (SELECT entity_id, o_orderkey AS record_id, t, row_number() OVER (PARTITION BY entity_id ORDER BY t, o_orderkey) AS k, count(*) OVER (PARTITION BY entity_id) AS n FROM ords) SELECT * FROM r WHERE k<=5 AND n>=5 OR k=1")
def _first_records(s, sf):
    return timeline.first_records(w.orders_long(s, sf).where("attr = 'status'").select("entity_id", F.col("o_orderkey").alias("record_id"), "t"))


# --- transitions ----------------------------------------------------------------------------------------------------

CNT = "attr:s dt:l v:s v2:s n:l"
for _name, _strategy in (("transition_window", "window"), ("transition_intervals", "intervals"), ("transition_differences", "differences"), ("transition_arrays", "array")):
    query(_name, CNT, f"WITH {FACTS}{CARRY}{INSTANTS}{COUNTS} SELECT * FROM cnt")(lambda s, sf, k=_strategy: transitions.count_transitions(w.profiles(s, sf, False), k))
query("transition_roles", CNT, "WITH f AS (SELECT DISTINCT conv_id, turn AS t, role FROM conversations) SELECT 'role' AS attr, y.t-x.t AS dt, x.role AS v, y.role AS v2, count(*) AS n FROM f x JOIN f y ON x.conv_id=y.conv_id AND y.t>x.t GROUP BY ALL")(lambda s, sf: transitions.count_transitions(w.conversation_roles(s, sf)))


@query("transition_merge", CNT, f"WITH {FACTS}{OBSERVED}{INSTANTS}{COUNTS} SELECT * FROM cnt")
def _merge(s, sf):
    p = w.observed_profiles(s, sf)
    half = lambda k: transitions.count_transitions(p.where(w.is_training(F.col("entity_id"), k)))
    return transitions.merge_counts(half(0), half(1))


def _model(s, sf, rare=None) -> transitions.TransitionModel:
    p = w.observed_profiles(s, sf)
    return transitions.derive(settle(transitions.count_transitions(p)), timeline.max_lifespan(p), rare)  # four parts read the counts


M = f"WITH {FACTS}{OBSERVED}{INSTANTS}{COUNTS}{MODEL}"
query("transition_prob", "attr:s dt:l v:s v2:s n:l p:d", f"{M} SELECT * FROM pairs")(lambda s, sf: _model(s, sf).pairs)
query("transition_rowmin", "attr:s dt:l v:s min_p:d", f"{M} SELECT * FROM rowp")(lambda s, sf: _model(s, sf).rows)
query("transition_prior", "attr:s dt:l v2:s col_n:l p_prior:d", f"{M} SELECT * FROM colp")(lambda s, sf: _model(s, sf).cols)
query("transition_global", "attr:s dt:l total_n:l p_same:d p_diff:d", f"{M} SELECT attr, dt, total_n, diag_n/total_n AS p_same, CASE WHEN off_n>0 THEN e_off/off_n ELSE 0 END AS p_diff FROM tot")(lambda s, sf: _model(s, sf).totals)
_PROBE = "probe AS (SELECT 'priority' AS attr, dt, v, v2 FROM (VALUES (0),(1),(3),(8),(40)) d(dt), (SELECT DISTINCT o_orderpriority AS v FROM orders UNION ALL SELECT 'X' UNION ALL SELECT 'Y') a, (SELECT DISTINCT o_orderpriority AS v2 FROM orders UNION ALL SELECT 'X' UNION ALL SELECT 'Y') b)"


_RULE = """asked_k AS (SELECT q.*, least(dt, (SELECT l FROM bounds z WHERE z.attr=q.attr)-1) AS k FROM probe q)"""
_RULES = "CASE WHEN q.dt=0 THEN 'zero' WHEN EXISTS (SELECT 1 FROM pairs z WHERE z.attr=q.attr AND z.dt=q.k AND z.v=q.v AND z.v2=q.v2) THEN 'seen' WHEN EXISTS (SELECT 1 FROM rowp z WHERE z.attr=q.attr AND z.dt=q.k AND z.v=q.v) THEN CASE WHEN EXISTS (SELECT 1 FROM colp z WHERE z.attr=q.attr AND z.dt=q.k AND z.v2=q.v2) THEN 'case1' ELSE 'case2' END WHEN EXISTS (SELECT 1 FROM colp z WHERE z.attr=q.attr AND z.dt=q.k AND z.v2=q.v2) THEN 'case3' WHEN q.v=q.v2 THEN 'case4_same' ELSE 'case4_diff' END AS rule"


@query("transition_lookup_cases", "attr:s dt:l v:s v2:s p:d rule:s", f"{M}, {_PROBE}, {_RULE} SELECT attr, dt, v, v2, {_look('p', 'q.dt', 'q.v', 'q.v2', 'q.attr')}, {_RULES} FROM asked_k q")
def _lookup(s, sf):
    values = read_table(s, sf, "orders").agg(F.array_union(F.collect_set("o_orderpriority"), F.lit(["X", "Y"])).alias("all"))
    probe = values.select("all", F.explode(F.lit([0, 1, 3, 8, 40])).alias("dt")).select("all", "dt", F.explode("all").alias("v")).select(F.lit("priority").alias("attr"), "dt", "v", F.explode("all").alias("v2"))
    return transitions.lookup(probe, _model(s, sf))


query("transition_report", "v:s v2:s dt_3:d dt_5:d dt_8:d dt_10:d", f"{M} SELECT v, v2, max(p) FILTER (dt=3) AS dt_3, max(p) FILTER (dt=5) AS dt_5, max(p) FILTER (dt=8) AS dt_8, max(p) FILTER (dt=10) AS dt_10 FROM pairs WHERE attr='priority' AND dt IN (3,5,8,10) GROUP BY ALL")(lambda s, sf: transitions.transition_report(_model(s, sf), "priority", [3, 5, 8, 10]))
query("category_transitions", "dt:l c:s c2:s same:b n:l p:d", f"WITH {FACTS_ALL}, part_f AS (SELECT * FROM facts WHERE attr='snation'){CARRY.replace('FROM facts', 'FROM part_f')}{INSTANTS}{COUNTS}, tax AS (SELECT n_name, r_name FROM nation JOIN region ON n_regionkey=r_regionkey), g AS (SELECT dt, a.r_name AS c, b.r_name AS c2, v=v2 AS same, sum(n) AS n FROM cnt JOIN tax a ON a.n_name=v JOIN tax b ON b.n_name=v2 GROUP BY ALL) SELECT *, n/sum(n) OVER (PARTITION BY dt, c) AS p FROM g")(lambda s, sf: transitions.category_transitions(transitions.count_transitions(w.profiles(s, sf).where("attr = 'snation'")), w.taxonomy(s, sf)))
query("recurrence_contrast", "attr:s dt:l v:s p_own:d p_all:d", f"{M} SELECT p.attr, p.dt, v, p AS p_own, diag_n/total_n AS p_all FROM pairs p JOIN tot USING (attr, dt) WHERE v=v2")(lambda s, sf: transitions.recurrence_contrast(_model(s, sf)))
query("value_stats", "attr:s value:s occurrences:l entities:l", f"WITH {FACTS_ALL}{CARRY}, u AS (SELECT entity_id, attr, unnest(vals) AS value FROM prof) SELECT attr, value, count(*) AS occurrences, count(DISTINCT entity_id) AS entities FROM u GROUP BY ALL")(lambda s, sf: generalise.value_stats(w.profiles(s, sf)))


@query("rare_fallback", "attr:s dt:l v:s v2:s p:d", f"{M}, rare AS (SELECT attr, value FROM (SELECT attr, unnest(vals) AS value FROM prof) GROUP BY ALL HAVING count(*) < 400) SELECT attr, dt, v, v2, p FROM pairs p WHERE NOT EXISTS (SELECT 1 FROM rare r WHERE r.attr=p.attr AND r.value IN (p.v, p.v2))")
def _rare(s, sf):
    p = w.observed_profiles(s, sf)
    return _model(s, sf, generalise.rare_values(generalise.value_stats(p), 400)).pairs


query("generalised_counts", CNT, f"WITH {FACTS_ALL}, part_f AS (SELECT entity_id, attr, r_name AS value, t FROM facts JOIN nation ON n_name=value JOIN region ON n_regionkey=r_regionkey WHERE attr='snation'){CARRY.replace('FROM facts', 'FROM part_f')}{INSTANTS}{COUNTS} SELECT * FROM cnt")(lambda s, sf: transitions.count_transitions(generalise.generalise(w.profiles(s, sf).where("attr = 'snation'"), w.taxonomy(s, sf))))
_SPEC = "UNION ALL SELECT 'order', count(DISTINCT o_orderkey)/count(*) FROM ords"
query("over_specific", "attr:s ratio:d", f"WITH {FACTS_ALL}{CARRY}, u AS (SELECT attr, value, count(*) AS k FROM (SELECT attr, unnest(vals) AS value FROM prof) GROUP BY ALL), r AS (SELECT attr, count(*)/sum(k) AS ratio FROM u GROUP BY attr {_SPEC}) SELECT * FROM r WHERE ratio > 0.5")(lambda s, sf: _over_specific(s, sf))


def _over_specific(s, sf):
    """The order itself as an attribute is as specific as values get."""
    order = w.orders_long(s, sf).where("attr = 'status'").select("entity_id", F.lit("order").alias("attr"), F.col("o_orderkey").cast("string").alias("value"), "t")
    return generalise.over_specific(generalise.value_stats(w.profiles(s, sf).unionByName(timeline.observed(order))), 0.5)


query("bucketed_counts", CNT, f"WITH {FACTS}, part_f AS (SELECT * FROM facts WHERE attr='priceband'){OBSERVED.replace('FROM facts', 'FROM part_f')}{INSTANTS}{COUNTS} SELECT * FROM cnt")(lambda s, sf: transitions.count_transitions(w.observed_profiles(s, sf).where("attr = 'priceband'")))

_TRIPLES = "tri AS (SELECT *, row_number() OVER (PARTITION BY entity_id, attr ORDER BY b) AS k FROM prof WHERE attr='priority'), qq AS (SELECT concat_ws('-', x.entity_id, x.k, y.k) AS qid, x.attr, x.b, x.e, x.vals, y.b AS b2, y.e AS e2, y.vals AS vals2 FROM tri x JOIN tri y ON x.entity_id=y.entity_id AND y.k=x.k+3)"


def _triple_queries(s, sf, back: bool) -> DataFrame:
    from pyspark.sql import Window

    p = w.observed_profiles(s, sf).where("attr = 'priority'").withColumn("k", F.row_number().over(Window.partitionBy("entity_id", "attr").orderBy("b")))
    y = p.select("entity_id", (F.col("k") - 3).alias("k"), F.col("b").alias("b2"), F.col("e").alias("e2"), F.col("vals").alias("vals2"))
    q = p.join(y, ["entity_id", "k"]).withColumn("qid", F.concat_ws("-", "entity_id", "k", F.col("k") + 3))
    if back:  # the later interval first: negative differences
        return q.select("qid", "attr", F.col("b2").alias("b"), F.col("e2").alias("e"), F.col("vals2").alias("vals"), F.col("b").alias("b2"), F.col("e").alias("e2"), F.col("vals").alias("vals2"))
    return q.select("qid", "attr", "b", "e", "vals", "b2", "e2", "vals2")


_P = _look("p", "k.dt", "k.v", "k.v2", "k.attr")
_SETP = f"asked AS (SELECT DISTINCT attr, dt, v, v2 FROM each), known AS MATERIALIZED (SELECT attr, dt, v, v2, {_P} FROM asked k), top AS (SELECT qid, w, dt, v2, max(p) AS p FROM each JOIN known USING (attr, dt, v, v2) GROUP BY ALL), per AS (SELECT qid, w, dt, avg(p) AS p FROM top GROUP BY ALL)"


@query("set_probability", "qid:s p:d", f"{M}, {_TRIPLES}, each AS (SELECT qid, 0 AS w, attr, b2-b AS dt, v, unnest(vals2) AS v2 FROM (SELECT *, unnest(vals) AS v FROM qq)), {_SETP} SELECT qid, p FROM per")
def _set_prob(s, sf):
    return transitions.set_probability(_triple_queries(s, sf, False).select("qid", "attr", (F.col("b2") - F.col("b")).alias("dt"), "vals", "vals2"), _model(s, sf))


for _name, _back in (("interval_probability", False), ("interval_probability_back", True)):
    query(_name, "qid:s p:d", f"{M}, {_TRIPLES}, inst AS (SELECT qid, attr, vals, vals2, t, unnest(range(b2, e2+1)) AS t2 FROM (SELECT *, unnest(range(b, e+1)) AS t FROM qq)), each AS (SELECT qid, t*1000+t2 AS w, attr, t2-t AS dt, v, unnest(vals2) AS v2 FROM (SELECT *, unnest(vals) AS v FROM inst)), {_SETP} SELECT qid, avg(p) AS p FROM per GROUP BY qid")(lambda s, sf, k=_back: transitions.interval_probability(_triple_queries(s, sf, k), _model(s, sf)))

# --- freshness ------------------------------------------------------------------------------------------------------

D = f"WITH {FACTS}{OBSERVED}{RECORDS}{DELAYS}"
NATURAL = RECORDS.replace("CASE WHEN l_linenumber<=3 THEN 'registry' WHEN l_linenumber<=5 THEN 'network' ELSE 'feed' END", "r_name").replace("CAST(o.t + CASE WHEN l_linenumber<=3 THEN 0 WHEN l_linenumber<=5 THEN CASE WHEN l_partkey%7=0 THEN 4 ELSE 0 END ELSE CASE WHEN l_partkey%4=0 THEN 0 ELSE 2+l_partkey%4 END END AS INT)", "CAST((year(l_shipdate)-1995)*4+quarter(l_shipdate)-1 AS INT)").replace("FROM lineitem", "FROM lineitem JOIN supplier ON l_suppkey=s_suppkey JOIN nation ON s_nationkey=n_nationkey JOIN region ON n_regionkey=r_regionkey")


def _delays(s, sf) -> DataFrame:
    return freshness.delays(w.matched(w.records(s, sf)), w.observed_profiles(s, sf))


def _dist(s, sf) -> DataFrame:
    return freshness.delay_distribution(_delays(s, sf))


query("value_delays", "entity_id:l record_id:s source:s attr:s value:s t:l eta:l", f"{D} SELECT * FROM dly")(_delays)
query("delay_distribution", "source:s attr:s eta:l n:l p:d", f"{D} SELECT * FROM dist")(_dist)
query("natural_delay_distribution", "source:s attr:s eta:l n:l p:d", f"WITH {FACTS}{OBSERVED}{NATURAL}{DELAYS} SELECT * FROM dist")(lambda s, sf: freshness.delay_distribution(freshness.delays(w.natural_records(s, sf), w.observed_profiles(s, sf))))
query("fresh_sources", "source:s least_p0:d", f"{D}, z AS (SELECT source, attr, coalesce(sum(p) FILTER (eta=0), 0) AS p0 FROM dist GROUP BY ALL) SELECT source, min(p0) AS least_p0 FROM z GROUP BY source HAVING min(p0) > 0.9")(lambda s, sf: freshness.fresh_sources(_dist(s, sf)))
query("delay_summary", "source:s attr:s p0:d mean_eta:d p95_eta:l", f"{D}, u AS (SELECT *, sum(p) OVER (PARTITION BY source, attr ORDER BY eta) AS upto FROM dist) SELECT source, attr, coalesce(sum(p) FILTER (eta=0), 0) AS p0, sum(eta*p) AS mean_eta, min(eta) FILTER (upto >= 0.95-1e-9) AS p95_eta FROM u GROUP BY ALL")(lambda s, sf: freshness.delay_summary(_dist(s, sf)))


@query("source_report", "source:s records:l matched:l first_t:l last_t:l freshness:d", f"{D}, r1 AS (SELECT record_id, any_value(source) AS source, min(t) AS t, max(entity_id%2=0) AS m FROM rec GROUP BY record_id), one AS (SELECT source, count(*) AS records, sum(CASE WHEN m THEN 1 ELSE 0 END) AS matched, min(t) AS first_t, max(t) AS last_t FROM r1 GROUP BY ROLLUP(source)), two AS (SELECT source, avg(CASE WHEN eta=0 THEN 1.0 ELSE 0.0 END) AS freshness FROM dly WHERE eta IS NOT NULL GROUP BY ROLLUP(source)) SELECT one.*, freshness FROM one LEFT JOIN two ON one.source IS NOT DISTINCT FROM two.source")
def _source_report(s, sf):
    return freshness.source_report(w.records(s, sf).withColumn("matched", F.col("owner") % 2 == 0), _delays(s, sf))


# --- similarity -----------------------------------------------------------------------------------------------------


@query("jaro_winkler_pairs", "a:s b:s similarity:d", "WITH n AS (SELECT DISTINCT p_name AS n FROM part) SELECT x.n AS a, y.n AS b, jaro_winkler_similarity(x.n, y.n) AS similarity FROM n x, n y WHERE x.n < y.n")
def _jw(s, sf):
    n = read_table(s, sf, "part").select(F.col("p_name").alias("a")).distinct()
    return similarity.with_jaro_winkler(n.join(n.withColumnRenamed("a", "b"), F.col("a") < F.col("b")), "a", "b")


_TOK = r"tok AS (SELECT doc_id AS id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS token FROM documents), btok AS (SELECT item_id AS id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS token FROM benchmark)"
_TF = "tf{0} AS (SELECT id, token, count(*) AS tf FROM {1} GROUP BY ALL), w{0} AS (SELECT id, token, tf*ln((SELECT count(DISTINCT id) FROM {1})/df) AS w FROM tf{0} JOIN (SELECT token, count(*) AS df FROM tf{0} GROUP BY ALL) USING (token)), n{0} AS (SELECT id, token, w/nn AS w FROM w{0} JOIN (SELECT id, sqrt(sum(w*w)) AS nn FROM w{0} GROUP BY id) USING (id) WHERE nn>0 AND w>0)"


@query("tfidf_pairs", "a:l b:l cosine:d", f"WITH {_TOK}, {_TF.format('x', 'tok')}, {_TF.format('y', 'btok')}, c AS (SELECT x.id AS a, y.id AS b, sum(x.w*y.w) AS cosine FROM nx x JOIN ny y USING (token) GROUP BY ALL) SELECT * FROM c WHERE cosine >= 0.3")
def _tfidf(s, sf):
    words = lambda df, key: df.select(F.col(key).alias("id"), F.explode(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"))).alias("token"))
    sides = [similarity.tfidf(words(read_table(s, sf, t), k)) for t, k in (("documents", "doc_id"), ("benchmark", "item_id"))]
    return similarity.tfidf_cosine(*sides).where("cosine >= 0.3")


# --- phase I --------------------------------------------------------------------------------------------------------

_ODD = lambda df: df.where(~w.is_training(F.col("entity_id")))
_SNAP = D + """, fresh AS (SELECT DISTINCT source FROM (SELECT source, min(p0) AS m FROM (SELECT source, attr, coalesce(sum(p) FILTER (eta=0), 0) AS p0 FROM dist GROUP BY ALL) GROUP BY source) WHERE m>0.9),
cm AS (SELECT entity_id, record_id, source, t, string_agg(attr || '=' || value, ';' ORDER BY attr || '=' || value) AS cluster FROM rec WHERE source IN (SELECT source FROM fresh) GROUP BY entity_id, record_id, source, t),
span AS (SELECT entity_id, cluster, min(t) AS t_min, max(t) AS t_max FROM cm GROUP BY ALL),
sig AS (SELECT DISTINCT entity_id, cluster, r.attr, [r.value] AS vals, t_min, t_max FROM cm JOIN rec r USING (entity_id, record_id) JOIN span USING (entity_id, cluster)),
att AS (SELECT r.entity_id, g.cluster, r.record_id, r.source, r.t, r.attr FROM rec r JOIN sig g ON r.entity_id=g.entity_id AND r.attr=g.attr AND g.vals=[r.value] AND r.t>=t_min JOIN dist d ON d.source=r.source AND d.attr=r.attr AND d.eta=greatest(r.t-t_max, 0) WHERE r.source NOT IN (SELECT source FROM fresh) AND d.p>0.2)"""


def _snapshot(s, sf, ids: bool = False) -> snapshot.Snapshot:
    dist = settle(snapshot.delay_distribution(w.histories(s, sf), w.ATTRS))
    tidy(s)
    return snapshot.of(w.histories(s, sf, ids), dist, w.ATTRS)


query("fresh_signatures", "entity_id:l cluster:s t_min:l t_max:l attr:s vals:a", f"{_SNAP} SELECT * FROM sig")(lambda s, sf: snapshot.signatures(_snapshot(s, sf)))
query("stale_attach_snapshot", "entity_id:l cluster:s record_id:s attr:s", f"{_SNAP} SELECT * FROM att")(lambda s, sf: snapshot.attach(_snapshot(s, sf, True)))
query("stale_residuals", "entity_id:l record_id:s attr:s", f"{_SNAP} SELECT entity_id, record_id, attr FROM rec r ANTI JOIN fresh USING (source) ANTI JOIN (SELECT DISTINCT entity_id, record_id, attr FROM att) a USING (entity_id, record_id, attr)")(lambda s, sf: snapshot.residuals(_snapshot(s, sf, True)))
query("cluster_confidence", "entity_id:l cluster:s attr:s conf:d", f"{_SNAP}, mem AS (SELECT DISTINCT entity_id, cluster, record_id, source, t FROM (SELECT entity_id, cluster, record_id, source, t FROM cm UNION ALL SELECT entity_id, cluster, record_id, source, t FROM att)), per AS (SELECT m.entity_id, m.cluster, g.attr, m.source, avg(coalesce(d.p, 0)) AS p FROM mem m JOIN sig g USING (entity_id, cluster) LEFT JOIN dist d ON d.source=m.source AND d.attr=g.attr AND d.eta=greatest(m.t-g.t_max, 0) GROUP BY ALL) SELECT entity_id, cluster, attr, sum(p) AS conf FROM per GROUP BY ALL")(lambda s, sf: snapshot.confidence(_snapshot(s, sf)))

_ONE_SCAN = f"WITH {ORDERS}{RECORDS}, body AS (SELECT entity_id, record_id, t, string_agg(attr || '=' || value, ';' ORDER BY attr) AS body FROM rec GROUP BY ALL), first AS (SELECT *, first_value(t) OVER f AS t0, first_value(record_id) OVER f AS r0 FROM body WINDOW f AS (PARTITION BY entity_id, body ORDER BY t, record_id)) SELECT entity_id, dense_rank() OVER (PARTITION BY entity_id ORDER BY t0, r0) AS cluster_id, record_id FROM first"
query("single_pass_clusters", "entity_id:l cluster_id:l record_id:s", _ONE_SCAN)(lambda s, sf: clustering.single_pass(w.matched(w.records(s, sf))))
# with every ninth record misspelt, likeness of strings finds the clusters of the records as they were
query("single_pass_similar", "entity_id:l cluster_id:l record_id:s", _ONE_SCAN)(lambda s, sf: clustering.single_pass(w.misspelt(w.matched(w.records(s, sf))), 0.95, similarity="text"))
query("stale_attach_sequential", "entity_id:l cluster_id:l origin:s attr:s vals:a conf:d")(lambda s, sf: clustering.generate(w.matched(w.records(s, sf)), _dist(s, sf)).signatures)

# --- phase II -------------------------------------------------------------------------------------------------------


def _simple_states(s, sf):
    """States for SQL: each fresh record's quarter is one, numbered by time; confidence 1. Profile: the clean prefix."""
    obs = w.observed_profiles(s, sf)
    sig = obs.where("b >= 14 and attr in ('status', 'priority')").select("entity_id", F.col("b").alias("cluster_id"), "attr", F.col("b").alias("t_min"), F.col("b").alias("t_max"), "vals", F.lit(1.0).alias("conf"))
    return obs.where("e <= 13"), sig


_STATES = "hist AS (SELECT * FROM prof WHERE e<=13), st AS (SELECT entity_id, b AS cluster_id, attr, b AS t_min, b AS t_max, vals FROM prof WHERE b>=14 AND attr IN ('status', 'priority'))"


@query("match_scores", "entity_id:l cluster_id:l score:d", f"{M}, {_STATES}, qq AS (SELECT concat_ws('/', h.entity_id, s.cluster_id, h.attr, h.b) AS qid, h.entity_id, s.cluster_id, h.attr, h.b, h.e, h.vals, t_min AS b2, t_max AS e2, s.vals AS vals2 FROM hist h JOIN st s ON s.entity_id=h.entity_id AND s.attr=h.attr), inst AS (SELECT qid, attr, vals, vals2, t, unnest(range(b2, e2+1)) AS t2 FROM (SELECT *, unnest(range(b, e+1)) AS t FROM qq)), each AS (SELECT qid, t*1000+t2 AS w, attr, t2-t AS dt, v, unnest(vals2) AS v2 FROM (SELECT *, unnest(vals) AS v FROM inst)), {_SETP}, ip AS (SELECT qid, avg(p) AS p FROM per GROUP BY qid), sc AS (SELECT entity_id, cluster_id, attr, avg(p) AS m FROM qq JOIN ip USING (qid) GROUP BY ALL) SELECT entity_id, cluster_id, coalesce(sum(m), 0)/3 AS score FROM st LEFT JOIN sc USING (entity_id, cluster_id, attr) GROUP BY ALL")
def _scores(s, sf):
    hist, sig = _simple_states(s, sf)
    return matching.match_score(matching.transit_score(hist, sig, _model(s, sf)), sig, 3)


@query("conflict_prune", "entity_id:l cluster_id:l", f"WITH {FACTS}{OBSERVED} SELECT DISTINCT h.entity_id, s.b AS cluster_id FROM prof h JOIN prof s ON h.entity_id=s.entity_id AND h.attr=s.attr WHERE h.attr='status' AND s.b-1<=h.e AND h.b<=s.e AND h.vals<>s.vals")
def _conflicts(s, sf):
    obs = w.observed_profiles(s, sf)
    sig = obs.select("entity_id", F.col("b").alias("cluster_id"), "attr", (F.col("b") - 1).alias("t_min"), F.col("e").alias("t_max"), "vals")
    return matching.conflicts(obs, sig, ["status"])


LOG = "entity_id:l round:l cluster_id:l score:d"


def _best(rows: str) -> str:
    """Live states with the target's best one and its score: the mean chance per attribute, over three attributes."""
    return f"""SELECT * EXCLUDE (each), first_value(cluster_id) OVER w AS best, first_value(each) OVER w AS score
  FROM (SELECT *, sum(CASE WHEN n>0 THEN s/n ELSE 0 END) OVER (PARTITION BY entity_id, cluster_id)/3 AS each FROM ({rows}))
  WINDOW w AS (PARTITION BY entity_id ORDER BY round(each, 12) DESC, cluster_id)"""


# term: the chance of getting from each triple of the profile (no from_id) and from each state to each other state, either way in time
_TERM = f"""org AS (SELECT entity_id, CAST(NULL AS INT) AS from_id, attr, b, e, vals FROM hist UNION ALL SELECT entity_id, cluster_id, attr, t_min, t_max, vals FROM st),
met AS (SELECT o.entity_id, from_id, cluster_id, s.attr, e-b AS l, o.vals, t_min-b AS b2, t_max-b AS e2, s.vals AS vals2 FROM org o JOIN st s ON o.entity_id=s.entity_id AND o.attr=s.attr WHERE from_id IS NULL OR from_id<>cluster_id),
qq AS MATERIALIZED (SELECT row_number() OVER () AS qid, * FROM (SELECT DISTINCT attr, l, vals, b2, e2, vals2 FROM met)),
inst AS (SELECT qid, attr, vals, vals2, t, unnest(range(b2, e2+1)) AS t2 FROM (SELECT *, unnest(range(0, l+1)) AS t FROM qq)),
way AS (SELECT qid, t*1000+t2 AS w, attr, abs(t2-t) AS dt, CASE WHEN t2<t THEN vals2 ELSE vals END AS x, CASE WHEN t2<t THEN vals ELSE vals2 END AS y FROM inst),
each AS (SELECT qid, w, attr, dt, v, unnest(y) AS v2 FROM (SELECT *, unnest(x) AS v FROM way)), {_SETP},
ip AS (SELECT qid, avg(p) AS p FROM per GROUP BY qid),
term AS MATERIALIZED (SELECT entity_id, from_id, cluster_id, attr, p FROM met JOIN qq USING (attr, l, vals, b2, e2, vals2) JOIN ip USING (qid))"""
_MERGED = f"""{M.replace("WITH", "WITH RECURSIVE", 1)}, {_STATES}, {_TERM},
clash AS MATERIALIZED (SELECT DISTINCT x.entity_id, x.cluster_id AS best, y.cluster_id FROM st x JOIN st y ON x.entity_id=y.entity_id AND x.attr=y.attr AND x.t_min<=y.t_max AND y.t_min<=x.t_max AND x.vals<>y.vals WHERE x.attr IN ('{"', '".join(w.SINGLE)}')),
seed AS (SELECT 1 AS round, st.entity_id, st.cluster_id, st.attr, coalesce(sum(p), 0.0) AS s, count(p) AS n FROM st LEFT JOIN term ON term.entity_id=st.entity_id AND term.cluster_id=st.cluster_id AND term.attr=st.attr AND from_id IS NULL GROUP BY ALL),
live AS ({_best("SELECT * FROM seed")} UNION ALL {_best("""SELECT l.round+1 AS round, l.entity_id, l.cluster_id, l.attr, l.s+coalesce(p, 0.0) AS s, l.n+CASE WHEN p IS NULL THEN 0 ELSE 1 END AS n FROM live l
  LEFT JOIN term t ON t.entity_id=l.entity_id AND t.from_id=l.best AND t.cluster_id=l.cluster_id AND t.attr=l.attr LEFT JOIN clash c ON c.entity_id=l.entity_id AND c.best=l.best AND c.cluster_id=l.cluster_id
  WHERE l.score>0.1 AND l.cluster_id<>l.best AND c.best IS NULL""")}),
log AS (SELECT DISTINCT entity_id, round, best AS cluster_id, score FROM live WHERE score>0.1)"""
# res: what holds at each instant of tri (entity_id, attr, b, e, vals, pr), as disjoint triples
_RESOLVED = """minst AS (SELECT entity_id, attr, t, vals, pr, b FROM (SELECT *, unnest(range(b, e+1)) AS t FROM tri)),
msets AS (SELECT entity_id, attr, t, CASE WHEN attr='status' THEN max_by(vals, (pr, -b, array_to_string(vals, '|'))) ELSE list_sort(list_distinct(flatten(list(vals)))) END AS vals FROM minst GROUP BY entity_id, attr, t)""" + OBSERVED.removeprefix(SETS).replace("prof AS", "res AS").replace("FROM sets", "FROM msets").replace("isl", "misl")


def _augment(s, sf, strategy):
    hist, sig = _simple_states(s, sf)
    members = sig.select("entity_id", "cluster_id", F.concat_ws("-", "entity_id", "cluster_id").alias("record_id"), F.lit("registry").alias("source"), F.col("t_min").alias("t")).distinct()
    return matching.augment(hist, clustering.States(members, sig.withColumn("origin", F.lit("fresh"))), _model(s, sf), w.ATTRS, w.SINGLE, 0.1, strategy)


query("augment_grouped", LOG, f"{_MERGED} SELECT * FROM log")(lambda s, sf: _augment(s, sf, "grouped").log)
query("augment_lazy", LOG, f"{_MERGED} SELECT * FROM log")(lambda s, sf: _augment(s, sf, "lazy").log)
query("augment_rounds", LOG, f"{_MERGED} SELECT * FROM log")(lambda s, sf: _augment(s, sf, "rounds").log)
query("augmented_profiles", SEQ, f"{_MERGED}, tri AS (SELECT *, 1e9 AS pr FROM hist UNION ALL SELECT entity_id, attr, t_min, t_max, vals, 1.0 FROM st JOIN log USING (entity_id, cluster_id)), {_RESOLVED} SELECT * FROM res")(lambda s, sf: _augment(s, sf, "grouped").profiles)
query("lambda_sweep", "lam:d accepted:l", f"{_MERGED}, low AS (SELECT min(score) OVER (PARTITION BY entity_id ORDER BY round) AS least FROM log) SELECT lam, (SELECT count(*) FROM low WHERE least>lam) AS accepted FROM (VALUES (0.1), (0.2), (0.3), (0.4)) z(lam)")(lambda s, sf: _sweep(_augment(s, sf, "grouped").log))


def _sweep(log: DataFrame) -> DataFrame:
    """How many states each threshold accepts, from one run."""
    out = None
    for lam in (0.1, 0.2, 0.3, 0.4):
        row = matching.cut_log(log, lam).agg(F.count("*").alias("accepted")).withColumn("lam", F.lit(lam))
        out = row if out is None else out.unionByName(row)
    return out


query("full_pipeline_quality", "entity_id:l matched:l precision:d recall:d")(lambda s, sf: pipeline.flagship(s, sf))
query("method_comparison", "method:s micro_precision:d micro_recall:d micro_accuracy:d micro_completeness:d")(lambda s, sf: pipeline.name_compare(pipeline.name_setting(s, sf)))

# --- careers: values that follow one another --------------------------------------------------------------------------

_TITLES = ", ".join(f"({k}, {i}, '{t}')" for k, track in enumerate(w.TRACKS) for i, t in enumerate(track))
_CAREER = f"""cper AS (SELECT o_custkey AS entity_id, CAST((year(o_orderdate)-1995)*4+quarter(o_orderdate)-1 AS INT) AS t, max(CASE WHEN o_orderkey*7919%100<45 THEN 1 ELSE 0 END) AS up, max(CASE WHEN o_orderkey*7919%100<45 AND o_orderkey*7919%100%5<4 THEN 1 ELSE 0 END) AS moved, max(CASE WHEN o_orderkey*31%100<8 THEN 1 ELSE 0 END) AS went FROM orders GROUP BY ALL),
cat AS (SELECT entity_id, t, sum(up) OVER k AS up, sum(moved) OVER k AS moved, sum(went) OVER k AS went FROM cper WINDOW k AS (PARTITION BY entity_id ORDER BY t)),
ladder(track, step, title) AS (VALUES {_TITLES}),
facts AS (SELECT entity_id, 'title' AS attr, title AS value, t FROM cat JOIN ladder ON track=entity_id%3 AND step=least(up, 4) UNION ALL SELECT entity_id, 'org', 'Company ' || chr(CAST(65+(entity_id*7+moved*5)%20 AS INT)), t FROM cat UNION ALL SELECT entity_id, 'location', {list(w.PLACES)}[CAST((entity_id*3+went)%{len(w.PLACES)}+1 AS INT)], t FROM cat)"""
query("career_sequences", SEQ, f"WITH {_CAREER}{OBSERVED} SELECT * FROM prof")(lambda s, sf: w.observed_profiles(s, sf, "careers"))
query("career_transitions", CNT, f"WITH {_CAREER}{OBSERVED}{INSTANTS}{COUNTS} SELECT * FROM cnt")(lambda s, sf: transitions.count_transitions(w.observed_profiles(s, sf, "careers")))
query("career_comparison", "method:s micro_precision:d micro_recall:d micro_accuracy:d micro_completeness:d")(lambda s, sf: pipeline.name_compare(pipeline.name_setting(s, sf, pipeline.CAREERS), pipeline.CAREERS))
query("career_linker_curve", "model:s theta:d precision:d recall:d")(lambda s, sf: pipeline.name_linker_curve(pipeline.name_setting(s, sf, pipeline.CAREERS), pipeline.CAREERS))

# --- baselines and measures -------------------------------------------------------------------------------------------

query("recurrence_model", "attr:s dt:l p_rec:d", f"{M} SELECT attr, dt, diag_n/total_n AS p_rec FROM tot")(lambda s, sf: baselines.recurrence_model(transitions.count_transitions(w.observed_profiles(s, sf))))


_DECAY = """sp AS (SELECT attr, coalesce(nb, e+1)-b AS len, nb IS NOT NULL AS closed FROM (SELECT *, lead(b) OVER (PARTITION BY entity_id, attr ORDER BY b) AS nb FROM prof)),
g AS (SELECT attr, unnest(range(0, greatest(max(e-b), 1)+1)) AS dt FROM prof GROUP BY attr),
h AS (SELECT g.attr, g.dt, coalesce(count(*) FILTER (closed AND len<=dt), 0) AS c, coalesce(count(*) FILTER (NOT closed AND len>=dt), 0) AS o FROM g JOIN sp USING (attr) GROUP BY ALL),
pr AS (SELECT x.attr, y.b-x.b AS d, count(*) AS every, count(*) FILTER (x.vals=y.vals) AS same FROM prof x JOIN prof y ON x.attr=y.attr AND x.entity_id<>y.entity_id AND y.b>=x.b AND y.b-x.b<=(SELECT max(dt) FROM g) GROUP BY ALL),
a AS (SELECT g.attr, g.dt, sum(same)/sum(every) AS agree FROM g JOIN pr ON pr.attr=g.attr AND d<=g.dt GROUP BY ALL),
dec AS (SELECT h.attr, h.dt, CASE WHEN c+o>0 THEN c/(c+o) ELSE 0 END AS disagree, coalesce(agree, 0) AS agree FROM h LEFT JOIN a USING (attr, dt))"""


@query("decay_model", "attr:s dt:l disagree:d agree:d", f"WITH {FACTS}{OBSERVED}, {_DECAY} SELECT * FROM dec")
def _decay(s, sf):
    return baselines.decay_model(w.observed_profiles(s, sf))


@query("static_link", "entity_id:l record_id:s score:d", f"WITH {FACTS}{OBSERVED}{RECORDS}, held AS (SELECT DISTINCT entity_id, attr, vals FROM prof WHERE e<=13), bst AS (SELECT r.entity_id, r.record_id, r.attr, max(CASE WHEN list_contains(vals, r.value) THEN 1.0 ELSE 0.0 END) AS sim FROM rec r JOIN held USING (entity_id, attr) GROUP BY ALL) SELECT entity_id, record_id, min(sim) AS score FROM bst GROUP BY ALL HAVING min(sim) >= 1.0")
def _static(s, sf):
    return baselines.static_link(w.matched(w.records(s, sf)), w.observed_profiles(s, sf).where("e <= 13"))


_NEAR = """met AS (SELECT s.entity_id, s.cluster_id, s.attr, greatest(0, t_min-h.e, h.b-t_max) AS gap, len(list_intersect(s.vals, h.vals))/len(list_distinct(list_concat(s.vals, h.vals))) AS sim FROM st s JOIN hist h ON s.entity_id=h.entity_id AND s.attr=h.attr), near AS (SELECT entity_id, cluster_id, attr, gap, max(sim) AS sim FROM met WHERE gap=(SELECT min(gap) FROM met m WHERE m.entity_id=met.entity_id AND m.cluster_id=met.cluster_id AND m.attr=met.attr) GROUP BY ALL)"""
_MEAN = "SELECT entity_id, cluster_id, CASE WHEN sum(w)>0 THEN sum(w*sim)/sum(w) ELSE 0 END AS score FROM wt GROUP BY ALL HAVING CASE WHEN sum(w)>0 THEN sum(w*sim)/sum(w) ELSE 0 END >= 0.4"


@query("weighted_link", "entity_id:l cluster_id:l score:d", f"{M}, {_STATES}, {_NEAR}, top AS (SELECT attr, max(dt) AS top FROM tot GROUP BY attr), wt AS (SELECT n.*, CASE WHEN gap=0 THEN 1.0 ELSE coalesce((SELECT diag_n/total_n FROM tot WHERE tot.attr=n.attr AND tot.dt=least(gap, top)), 0) END AS w FROM near n JOIN top USING (attr)) {_MEAN}")
def _weighted(s, sf):
    hist, sig = _simple_states(s, sf)
    rec = baselines.recurrence_model(transitions.count_transitions(w.observed_profiles(s, sf)))
    return baselines.weighted_link(sig, hist, baselines.weights_from_recurrence(rec), 0.4)


_DECAYED = "top AS (SELECT attr, max(dt) AS top FROM dec GROUP BY attr), wt AS (SELECT n.*, CASE WHEN gap=0 THEN 1.0 WHEN sim>=0.8 THEN 1-agree ELSE 1-disagree END AS w FROM near n JOIN top USING (attr) JOIN dec ON dec.attr=n.attr AND dec.dt=least(gap, top))"
query("decay_weighted_link", "entity_id:l cluster_id:l score:d", f"WITH {FACTS}{OBSERVED}, {_STATES}, {_NEAR}, {_DECAY}, {_DECAYED} {_MEAN}")(lambda s, sf: baselines.weighted_link(_simple_states(s, sf)[1], _simple_states(s, sf)[0], baselines.weights_from_decay(baselines.decay_model(w.observed_profiles(s, sf))), 0.4))


@query("profile_from_records", SEQ, f"WITH {FACTS}{OBSERVED}{RECORDS}, sets2 AS (SELECT entity_id, attr, t, list_sort(list(DISTINCT value)) AS vals FROM rec GROUP BY ALL), z AS (SELECT entity_id, attr, t AS b, coalesce(lead(t) OVER (PARTITION BY entity_id, attr ORDER BY t)-1, t) AS e, vals FROM sets2), y AS (SELECT *, sum(CASE WHEN lag_v IS NOT DISTINCT FROM vals AND lag_e+1=b THEN 0 ELSE 1 END) OVER (PARTITION BY entity_id, attr ORDER BY b) AS g FROM (SELECT *, lag(vals) OVER (PARTITION BY entity_id, attr ORDER BY b) AS lag_v, lag(e) OVER (PARTITION BY entity_id, attr ORDER BY b) AS lag_e FROM z)) SELECT entity_id, attr, min(b) AS b, max(e) AS e, any_value(vals) AS vals FROM y GROUP BY entity_id, attr, g")
def _from_records(s, sf):
    return baselines.profile_from_records(w.matched(w.records(s, sf)))


query("linkage_quality", "micro_precision:d micro_recall:d macro_precision:d macro_recall:d entities:l", f"WITH {FACTS}{OBSERVED}{RECORDS}, ids AS (SELECT DISTINCT entity_id, record_id, source FROM rec), res AS (SELECT entity_id, record_id FROM ids WHERE source<>'feed' UNION SELECT entity_id+1, record_id FROM ids WHERE source='network'), tru AS (SELECT entity_id, record_id FROM ids), c AS (SELECT entity_id, count(*) FILTER (r.record_id IS NOT NULL AND t.record_id IS NOT NULL) AS hit, count(r.record_id) AS found, count(t.record_id) AS wanted FROM res r FULL JOIN tru t USING (entity_id, record_id) GROUP BY entity_id) SELECT sum(hit)/sum(found) AS micro_precision, sum(hit)/sum(wanted) AS micro_recall, avg(CASE WHEN found>0 THEN hit/found END) AS macro_precision, avg(CASE WHEN wanted>0 THEN hit/wanted END) AS macro_recall, count(*) AS entities FROM c")(lambda s, sf: _planted_links(s, sf))


def _planted_links(s, sf):
    ids = w.matched(w.records(s, sf)).select("entity_id", "record_id", "source").distinct()
    wrong = ids.where("source = 'network'").select((F.col("entity_id") + 1).alias("entity_id"), "record_id")
    return metrics.linkage_quality(ids.where("source <> 'feed'").select("entity_id", "record_id").union(wrong), ids)


query("profile_quality", "micro_accuracy:d micro_completeness:d macro_accuracy:d macro_completeness:d entities:l", f"WITH {FACTS}{SETS}{OBSERVED.removeprefix(SETS).replace('prof AS', 'obs AS')}, chg AS (SELECT * FROM (SELECT *, lag(vals) OVER (PARTITION BY entity_id, attr ORDER BY t) AS pv FROM sets) WHERE pv IS DISTINCT FROM vals), car AS (SELECT entity_id, attr, t AS b, coalesce(lead(t) OVER (PARTITION BY entity_id, attr ORDER BY t)-1, greatest(t, 27)) AS e, vals FROM chg), r AS (SELECT entity_id, attr, t, unnest(vals) AS value FROM (SELECT entity_id, attr, vals, unnest(range(b, e+1)) AS t FROM car)), g AS (SELECT entity_id, attr, t, unnest(vals) AS value FROM (SELECT entity_id, attr, vals, unnest(range(b, e+1)) AS t FROM obs)), c AS (SELECT entity_id, count(*) FILTER (x AND y) AS hit, count(*) FILTER (x) AS found, count(*) FILTER (y) AS wanted FROM (SELECT entity_id, r.k IS NOT NULL AS x, g.k IS NOT NULL AS y FROM (SELECT *, 1 AS k FROM r) r FULL JOIN (SELECT *, 1 AS k FROM g) g USING (entity_id, attr, t, value)) GROUP BY entity_id) SELECT sum(hit)/sum(found) AS micro_accuracy, sum(hit)/sum(wanted) AS micro_completeness, avg(hit/found) AS macro_accuracy, avg(hit/wanted) AS macro_completeness, count(*) AS entities FROM c")(lambda s, sf: metrics.profile_quality(w.profiles(s, sf, False), w.observed_profiles(s, sf)))
query("evolution_stats", "attr:s share:d", f"WITH {FACTS}{OBSERVED}, per AS (SELECT entity_id, attr, count(*) AS k FROM prof GROUP BY ALL), st AS (SELECT entity_id, b, count(DISTINCT attr) AS k FROM (SELECT *, row_number() OVER (PARTITION BY entity_id, attr ORDER BY b) AS r FROM prof) WHERE r>1 GROUP BY ALL), mx AS (SELECT entity_id, max(k) AS k FROM st GROUP BY ALL), every AS (SELECT DISTINCT entity_id FROM prof) SELECT attr, avg(CASE WHEN k=1 THEN 1.0 ELSE 0.0 END) AS share FROM per GROUP BY attr UNION ALL SELECT 'together', avg(CASE WHEN coalesce(k, 0)>=2 THEN 1.0 ELSE 0.0 END) FROM every LEFT JOIN mx USING (entity_id)")(lambda s, sf: metrics.evolution_stats(w.observed_profiles(s, sf)))

# --- operators around the methods ---------------------------------------------------------------------------------------

query("pages_records", "record_id:l source:s attr:s vals:a", "WITH p AS (SELECT page_id AS record_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS source, regexp_extract(html, '<html lang=\"([a-z]+)\"', 1) AS lang, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages) SELECT record_id, source, 'lang' AS attr, [lang] AS vals FROM p WHERE lang<>'' UNION ALL SELECT record_id, source, 'title', [title] FROM p WHERE title<>''")(lambda s, sf: w.page_records(s, sf))
query("props_json", "k:s n:l total:d", "SELECT json_extract_string(props, '$.k') AS k, count(*) AS n, sum(value) AS total FROM events GROUP BY 1")(lambda s, sf: read_table(s, sf, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n"), F.sum("value").alias("total")))
_EV = "facts AS (SELECT user_id AS entity_id, 'type' AS attr, event_type AS value, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS t FROM events)"
query("events_profiles", SEQ, f"WITH {_EV}{OBSERVED} SELECT * FROM prof")(lambda s, sf: timeline.observed(w.event_facts(s, sf).where("attr = 'type'")))
query("event_windows", "event_type:s start:s n:l", "SELECT event_type, strftime(time_bucket(INTERVAL '6 hours', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events GROUP BY ALL")(lambda s, sf: read_table(s, sf, "events").groupBy(F.window("ts", "6 hours"), "event_type").agg(F.count("*").alias("n")).select("event_type", F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"))
query("event_sessions", "user_id:l start:s n:l", "WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL '4 hours' THEN 0 ELSE 1 END AS new FROM events), g AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM g GROUP BY user_id, k")(lambda s, sf: read_table(s, sf, "events").groupBy(F.session_window("ts", "4 hours"), "user_id").agg(F.count("*").alias("n"), F.min("ts").alias("first")).select("user_id", F.date_format("first", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"))
query("source_rollup", "source:s attr:s level:l n:l", f"WITH {FACTS}{OBSERVED}{RECORDS} SELECT source, attr, grouping(source, attr) AS level, count(*) AS n FROM rec GROUP BY ROLLUP(source, attr)")(lambda s, sf: relational.rollup_report(w.records(s, sf), ["source", "attr"], n=F.count("*")))
query("top_transitions", "dt:l v:s v2:s n:l rank:l", f"{M} SELECT * FROM (SELECT dt, v, v2, n, row_number() OVER (PARTITION BY dt ORDER BY n DESC, v, v2) AS rank FROM pairs WHERE attr='priority') WHERE rank<=3")(lambda s, sf: relational.top_k(_model(s, sf).pairs.where("attr = 'priority'"), ["dt"], [F.desc("n"), F.col("v"), F.col("v2")], 3))
query("majority_priority", "entity_id:l modes:a", f"WITH {FACTS}, n AS (SELECT entity_id, value, count(*) AS n FROM facts WHERE attr='priority' GROUP BY ALL) SELECT entity_id, list_sort(list(value)) AS modes FROM n x WHERE n=(SELECT max(n) FROM n y WHERE y.entity_id=x.entity_id) GROUP BY entity_id")(lambda s, sf: relational.with_majority(w.facts(s, sf, False).where("attr = 'priority'"), ["entity_id"], "value"))
query("fact_set_ops", "op:s n:l", f"WITH {FACTS}, a AS (SELECT DISTINCT entity_id, value FROM facts WHERE attr='priority' AND t<=13), b AS (SELECT DISTINCT entity_id, value FROM facts WHERE attr='priority' AND t>13) SELECT 'both' AS op, count(*) AS n FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'lost', count(*) FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT 'any', count(*) FROM (SELECT * FROM a UNION SELECT * FROM b)")(lambda s, sf: _set_ops(w.facts(s, sf, False).where("attr = 'priority'")))


def _set_ops(f: DataFrame) -> DataFrame:
    a, b = (f.where(c).select("entity_id", "value").distinct() for c in ("t <= 13", "t > 13"))
    count = lambda df, op: df.agg(F.count("*").alias("n")).withColumn("op", F.lit(op))
    return count(relational.intersection(a, b, ["entity_id", "value"]), "both").unionByName(count(relational.difference(a, b, ["entity_id", "value"]), "lost")).unionByName(count(a.union(b).distinct(), "any"))


@query("wide_to_long", "o_orderkey:l attr:s value:s", "SELECT o_orderkey, 'o_orderstatus' AS attr, o_orderstatus AS value FROM orders WHERE o_orderstatus<>'' UNION ALL SELECT o_orderkey, 'o_orderpriority', o_orderpriority FROM orders WHERE o_orderpriority<>''")
def _long(s, sf):
    return relational.wide_to_long(read_table(s, sf, "orders").select("o_orderkey", "o_orderstatus", "o_orderpriority"), ["o_orderkey"], ["o_orderstatus", "o_orderpriority"])


@query("as_of_value", "entity_id:l record_id:s t:l status:s", f"WITH {FACTS}{RECORDS}, s AS (SELECT entity_id, t, max(value) AS status FROM facts WHERE attr='status' GROUP BY ALL), l AS (SELECT DISTINCT entity_id, record_id, t FROM rec WHERE source='feed') SELECT l.entity_id, l.record_id, l.t, s.status FROM l ASOF LEFT JOIN s ON l.entity_id=s.entity_id AND l.t>=s.t")
def _as_of(s, sf):
    status = w.facts(s, sf, False).where("attr = 'status'").groupBy("entity_id", "t").agg(F.max("value").alias("status"))
    left = w.matched(w.records(s, sf)).where("source = 'feed'").select("entity_id", "record_id", "t").distinct()
    return relational.as_of(left, status, ["entity_id"], "t", "status")


@query("interval_overlap_join", "entity_id:l b:l e:l b2:l e2:l", f"WITH {FACTS}{CARRY} SELECT x.entity_id, x.b, x.e, y.b AS b2, y.e AS e2 FROM prof x JOIN prof y ON x.entity_id=y.entity_id AND x.attr='priority' AND y.attr='priceband' WHERE x.b<=y.e AND y.b<=x.e")
def _overlap(s, sf):
    p = w.profiles(s, sf, False)
    right = p.where("attr = 'priceband'").select("entity_id", F.col("b").alias("b2"), F.col("e").alias("e2"))
    return relational.interval_join(p.where("attr = 'priority'").select("entity_id", "b", "e"), right, ["entity_id"], 8)


_SOUND = "substr(upper(p_name), 1, 1) || rpad(substr(replace(substr({runs}, 2), '0', ''), 1, 3), 3, '0')"
_CODES = "translate(substr(upper(p_name), 1, 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', '01230127022455012623017202') || regexp_replace(replace(translate(substr(upper(p_name), 2), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', '01230127022455012623017202'), '7', ''), '[^0-9]', '0', 'g')"
for _digit in "123456":
    _CODES = f"regexp_replace({_CODES}, '{_digit}+', '{_digit}', 'g')"
query("name_soundex_blocks", "code:s n:l", f"SELECT {_SOUND.format(runs=_CODES)} AS code, count(*) AS n FROM part GROUP BY ALL")(lambda s, sf: similarity.soundex_blocks(read_table(s, sf, "part"), "p_name").groupBy("code").agg(F.count("*").alias("n")))

_PAIRS = "pp AS (SELECT x.attr, greatest(1, y.b-x.e) AS low, y.e-x.b AS high FROM prof x JOIN prof y ON x.entity_id=y.entity_id AND x.attr=y.attr AND x.b<=y.b)"


@query("triple_pair_ranges", "attr:s low:l high:l n:l", f"WITH {FACTS}{OBSERVED}, {_PAIRS} SELECT attr, low, high, count(*) AS n FROM pp WHERE low<=high GROUP BY ALL")
def _pair_ranges(s, sf):
    tables.register(s)
    seq = w.observed_profiles(s, sf).groupBy("entity_id", "attr").agg(F.collect_list(F.struct("b", "e")).alias("seq"))
    return s.sql("select q.attr, low, high, count(*) as n from {q} q, lateral triple_pairs(q.seq) group by q.attr, low, high", q=seq)


query("cost_counters", "attr:s sequences:l triple_pairs:l instant_pairs:l", f"WITH {FACTS}{OBSERVED}, tp AS (SELECT x.attr, count(*) AS triple_pairs FROM prof x JOIN prof y ON x.entity_id=y.entity_id AND x.attr=y.attr AND x.b<=y.b GROUP BY ALL), h AS (SELECT entity_id, attr, unnest(range(b, e+1)) AS t FROM prof), ip AS (SELECT x.attr, count(*) AS instant_pairs FROM h x JOIN h y ON x.entity_id=y.entity_id AND x.attr=y.attr AND x.t<y.t GROUP BY ALL), sq AS (SELECT attr, count(DISTINCT entity_id) AS sequences FROM prof GROUP BY ALL) SELECT * FROM sq JOIN tp USING (attr) JOIN ip USING (attr)")(lambda s, sf: metrics.cost_counters(w.observed_profiles(s, sf)))


@query("as_of_recent", "entity_id:l record_id:s t:l status:s", f"WITH {FACTS}{RECORDS}, s AS (SELECT entity_id, t, max(value) AS status FROM facts WHERE attr='status' GROUP BY ALL), l AS (SELECT DISTINCT entity_id, record_id, t FROM rec WHERE source='feed') SELECT l.entity_id, l.record_id, l.t, max_by(s.status, s.t) AS status FROM l LEFT JOIN s ON s.entity_id=l.entity_id AND s.t<=l.t AND s.t>=l.t-2 GROUP BY ALL")
def _recent(s, sf):
    status = w.facts(s, sf, False).where("attr = 'status'").groupBy("entity_id", "t").agg(F.max("value").alias("status"))
    left = w.matched(w.records(s, sf)).where("source = 'feed'").select("entity_id", "record_id", "t").distinct()
    return relational.as_of(left, status, ["entity_id"], "t", "status", 2)


query("augment_anew", LOG, f"{_MERGED} SELECT * FROM log")(lambda s, sf: _augment(s, sf, "anew").log)
query("threshold_curve", "lam:d found:l hit:l wanted:l precision:d recall:d")(lambda s, sf: pipeline.threshold_curve(pipeline.name_setting(s, sf)))
query("model_ablation", "model:s micro_precision:d micro_recall:d")(lambda s, sf: pipeline.model_ablation(s, sf))
query("repeated_comparison", "method:s micro_precision:d micro_recall:d micro_accuracy:d micro_completeness:d")(lambda s, sf: pipeline.repeated(s, sf))
query("phase_runtimes", "method:s phase:s seconds:d")(lambda s, sf: pipeline.phase_runtimes(s, sf))
query("pruning_ablation", "pruning:s micro_precision:d micro_recall:d")(lambda s, sf: pipeline.pruning_ablation(pipeline.name_setting(s, sf)))
query("single_source_comparison", "method:s micro_precision:d micro_recall:d micro_accuracy:d micro_completeness:d")(pipeline.single_source_compare)

# --- the same statistics kept up to date on streams ----------------------------------------------------------------------

query("stream_windows", "event_type:s start:s n:l", ORACLES["event_windows"])(lambda s, sf: drain(maintenance.source_windows(stream_table(s, sf, "events"), "6 hours"), "complete", "windows").select("event_type", F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"))


@query("stream_delays", "source:s attr:s eta:l n:l", f"{D} SELECT source, attr, eta, n FROM dist")
def _stream_delays(s, sf):
    recs = w.matched(w.records(s, sf, lines=stream_table(s, sf, "lineitem"))).withColumn("value", F.explode("vals"))
    return drain(maintenance.running_delays(recs, w.observed_profiles(s, sf)), "complete", "delays")


@query("stream_transitions", CNT, f"WITH {_EV}{OBSERVED}{INSTANTS}{COUNTS} SELECT * FROM cnt")
def _stream_transitions(s, sf):
    facts = w.event_facts(s, sf, stream_table(s, sf, "events")).where("attr = 'type'")
    return transitions.counts_from_points(drain(maintenance.running_transitions(facts), "append", "points"))

# --- parts that the whole methods use, by themselves ----------------------------------------------------------------------


@query("stored_model", "attr:s dt:l v:s v2:s n:l p:d", f"{M} SELECT * FROM pairs")
def _stored(s, sf):
    """The model written by attribute and read back."""
    path = f"{shared_folder(s)}/model-{uuid.uuid4().hex}"
    save_parts(_model(s, sf), path)
    return load_parts(s, transitions.TransitionModel, path).pairs


@query("support_confidence", "entity_id:l cluster:s conf:d", f"{_SNAP} SELECT entity_id, cluster, count(DISTINCT source) AS conf FROM (SELECT entity_id, cluster, source FROM cm UNION ALL SELECT entity_id, cluster, source FROM att) GROUP BY ALL")
def _support(s, sf):
    return snapshot.support(_snapshot(s, sf))


@query("record_similarity", "a:l b:l similarity:d", f"WITH {FACTS_ALL}{CARRY}, nm AS (SELECT c_custkey AS entity_id, n_name || '-' || c_mktsegment AS name FROM customer JOIN nation ON c_nationkey=n_nationkey), v AS (SELECT name, entity_id AS id, attr, vals FROM prof JOIN nm USING (entity_id) WHERE b<=12 AND e>=12) SELECT x.id AS a, y.id AS b, min(len(list_intersect(x.vals, y.vals))/len(list_distinct(list_concat(x.vals, y.vals)))) AS similarity FROM v x JOIN v y ON x.name=y.name AND x.attr=y.attr AND x.id<y.id GROUP BY ALL")
def _record_similarity(s, sf):
    held = timeline.carry_forward(w.facts(s, sf).where("t <= 12"), w.HORIZON)  # later facts do not change what holds at 12
    now = timeline.values_at(held, 12).join(w.names(s, sf), "entity_id").withColumnRenamed("entity_id", "id")
    return similarity.record_similarity(now, now).where("a < b")


@query("long_to_wide", "o_orderkey:l status:s priority:s", "SELECT o_orderkey, o_orderstatus AS status, o_orderpriority AS priority FROM orders")
def _wide(s, sf):
    wide = relational.long_to_wide(w.orders_long(s, sf).where("attr <> 'priceband'"), ["o_orderkey"])
    return wide.select("o_orderkey", F.col("values")["status"].alias("status"), F.col("values")["priority"].alias("priority"))


query("fresh_sources_strict", "source:s least_p0:d", f"{D}, z AS (SELECT source, attr, coalesce(sum(p) FILTER (eta=0), 0) AS p0 FROM dist GROUP BY ALL) SELECT source, min(p0) AS least_p0 FROM z GROUP BY source HAVING min(p0) > 0.3 AND count(DISTINCT attr) = 3")(lambda s, sf: freshness.fresh_sources(_dist(s, sf), 0.3, "stale", tuple(w.ATTRS)))


@query("resolved_overlaps", SEQ, f"WITH {FACTS}{CARRY}, tri AS (SELECT entity_id, attr, b, e, vals, 1.0 AS pr FROM prof UNION ALL SELECT entity_id, attr, b+1, e+2, vals, 2.0 FROM prof), {_RESOLVED} SELECT * FROM res")
def _resolved(s, sf):
    p = w.profiles(s, sf, False)
    late = p.select("entity_id", "attr", (F.col("b") + 1).alias("b"), (F.col("e") + 2).alias("e"), "vals", F.lit(2.0).alias("priority"))
    return timeline.resolve_overlaps(p.select("entity_id", "attr", "b", "e", "vals", F.lit(1.0).alias("priority")).unionByName(late), ["status"])
