"""What the proposed method is compared with: recurrence, decay, weighted similarity, static linkage."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.similarity import with_jaro_winkler
from . import timeline, transitions


def recurrence_model(counts: DataFrame) -> DataFrame:
    """(attr, dt, p_rec): how often the same value is seen after dt, one number for all values."""
    same = F.sum(F.when(F.col("v") == F.col("v2"), F.col("n")).otherwise(0))
    return counts.groupBy("attr", "dt").agg((same / F.sum("n")).alias("p_rec"))


def decay_model(profiles: DataFrame) -> DataFrame:
    """(attr, dt, disagree, agree): chance that a value changes within dt; that two entities share a value within dt.

    A span ends with the change of the set, the last of a sequence is open. Agreement is over pairs of different entities'
    observations of the first instant of each span, counted by histograms of (value, instant), never by pairs of entities.
    """
    w = Window.partitionBy(*timeline.KEY).orderBy("b")
    spans = profiles.select(*timeline.KEY, (F.coalesce(F.lead("b").over(w), F.col("e") + 1) - F.col("b")).alias("length"), F.lead("b").over(w).isNotNull().alias("closed"))
    hist = spans.groupBy("attr", "length").agg(F.sum(F.col("closed").cast("int")).alias("closed"), F.sum((~F.col("closed")).cast("int")).alias("open"))
    grid = profiles.groupBy("attr").agg(F.max(F.col("e") - F.col("b")).alias("m")).select("attr", F.explode(F.sequence(F.lit(0), F.greatest(F.col("m"), F.lit(1)))).alias("dt"))
    hit = grid.join(hist, "attr").groupBy("attr", "dt").agg(F.sum(F.when(F.col("length") <= F.col("dt"), F.col("closed")).otherwise(0)).alias("c"), F.sum(F.when(F.col("length") >= F.col("dt"), F.col("open")).otherwise(0)).alias("o"), F.sum("closed").alias("all"))
    disagree = hit.select("attr", "dt", F.coalesce(F.try_divide(F.col("c"), F.col("c") + F.col("o")), F.lit(0.0)).alias("disagree"))
    seen = profiles.select("attr", F.array_join("vals", "|").alias("v"), F.col("b").alias("t"))
    n = seen.groupBy("attr", "v", "t").agg(F.count("*").alias("n"))
    own = profiles.select(*timeline.KEY, F.array_join("vals", "|").alias("v"), F.col("b").alias("t")).groupBy(*timeline.KEY, "v", "t").agg(F.count("*").alias("n"))

    def near(df: DataFrame, keys: list[str], name: str) -> DataFrame:
        """(attr, d, name): pairs of observations at distance d, by histogram."""
        other = df.select(*keys, F.col("t").alias("t2"), F.col("n").alias("n2"))
        return df.join(other, keys).where("t2 >= t").groupBy("attr", (F.col("t2") - F.col("t")).alias("d")).agg(F.sum(F.col("n") * F.col("n2")).alias(name))

    marginal = n.groupBy("attr", "t").agg(F.sum("n").alias("n"))
    own_t = own.groupBy(*timeline.KEY, "t").agg(F.sum("n").alias("n"))
    parts = near(marginal, ["attr"], "every").join(near(n, ["attr", "v"], "same"), ["attr", "d"], "left").join(near(own_t, timeline.KEY, "own_all"), ["attr", "d"], "left").join(near(own, [*timeline.KEY, "v"], "own_same"), ["attr", "d"], "left").fillna(0)
    pairs = parts.select("attr", "d", (F.col("every") - F.col("own_all")).alias("every"), (F.col("same") - F.col("own_same")).alias("same"))
    agree = grid.join(pairs, "attr").where("d <= dt").groupBy("attr", "dt").agg(F.coalesce(F.try_divide(F.sum("same"), F.sum("every")), F.lit(0.0)).alias("agree"))
    return disagree.join(agree, ["attr", "dt"], "left").fillna(0.0)


def weights_from_recurrence(rec: DataFrame) -> DataFrame:
    """(attr, dt, w_agree, w_disagree): both count as values recur after that time. Where values come back, agreement is
    expected and disagreement speaks against a link as much; where they do not, neither says anything.
    """
    return rec.select("attr", "dt", F.col("p_rec").alias("w_agree"), F.col("p_rec").alias("w_disagree"))


def weights_from_decay(decay: DataFrame) -> DataFrame:
    return decay.select("attr", "dt", (1 - F.col("agree")).alias("w_agree"), (1 - F.col("disagree")).alias("w_disagree"))


def weighted_link(states: DataFrame, profiles: DataFrame, weights: DataFrame, theta: float) -> DataFrame:
    """(entity_id, cluster_id, score) of states (entity_id, cluster_id, attr, vals, t_min, t_max) linked to their target.

    Per attribute the nearest triple of the profile is compared; agreement and disagreement weigh by the time between,
    and the weighted mean of the similarities has to reach ``theta``.
    """
    held = profiles.select("entity_id", "attr", "b", "e", F.col("vals").alias("held"))
    gap = F.greatest(F.lit(0), F.col("t_min") - F.col("e"), F.col("b") - F.col("t_max"))
    sim = F.size(F.array_intersect("vals", "held")) / F.size(F.array_union("vals", "held"))
    met = states.join(held, ["entity_id", "attr"]).select("entity_id", "cluster_id", "attr", gap.alias("gap"), sim.alias("sim"))
    near = met.groupBy("entity_id", "cluster_id", "attr").agg(F.max_by("sim", F.struct(F.negative("gap"), "sim")).alias("sim"), F.min("gap").alias("gap"))
    top = weights.groupBy("attr").agg(F.max("dt").alias("top"))
    asked = near.join(top, "attr").withColumn("dt", F.least("gap", "top"))
    rows = asked.join(weights, ["attr", "dt"], "left")
    w = F.when(F.col("gap") == 0, 1.0).otherwise(F.coalesce(F.when(F.col("sim") >= 0.8, F.col("w_agree")).otherwise(F.col("w_disagree")), F.lit(0.0)))
    out = rows.groupBy("entity_id", "cluster_id").agg(F.coalesce(F.try_divide(F.sum(w * F.col("sim")), F.sum(w)), F.lit(0.0)).alias("score"))
    return out.where(F.col("score") >= theta)


def probability_link(states: DataFrame, profiles: DataFrame, weights, theta: float, n_attrs: int) -> DataFrame:
    """(entity_id, cluster_id, score) by one linker for any temporal model: similarities weighted by the model's probability.

    Per attribute the nearest triple of the profile is compared; the similarity of its values and the state's, single values
    by Jaro-Winkler and sets by the share of equal ones, weighs by the probability that the model gives for the time
    between. ``weights`` is a table (attr, dt, p_rec), alike for all values, or a transition model. The sum over
    ``n_attrs`` attributes has to reach ``theta`` on average; attributes that one side lacks add 0.
    """
    held = profiles.select("entity_id", "attr", "b", "e", F.col("vals").alias("held"))
    gap = F.greatest(F.lit(0), F.col("t_min") - F.col("e"), F.col("b") - F.col("t_max"))
    met = states.join(held, ["entity_id", "attr"]).withColumn("gap", gap)
    place = F.row_number().over(Window.partitionBy("entity_id", "cluster_id", "attr").orderBy("gap", F.desc(F.size(F.array_intersect("vals", "held"))), "b"))
    near = met.withColumn("place", place).where("place = 1").select("entity_id", "cluster_id", "attr", "gap", (F.col("t_min") < F.col("b")).alias("back"), "vals", "held")
    shape = ["attr", "vals", "held"]
    single = (F.size("vals") == 1) & (F.size("held") == 1)
    pairs = near.select(*shape).distinct().withColumns({"x": F.when(single, F.element_at("vals", 1)), "y": F.when(single, F.element_at("held", 1))})
    text = with_jaro_winkler(pairs.where("x is not null"), "x", "y", "sim").select(*shape, "sim")
    equal = pairs.where("x is null").select(*shape, (F.size(F.array_intersect("vals", "held")) / F.size(F.array_union("vals", "held"))).alias("sim"))
    rows = near.join(text.unionByName(equal), shape)
    if isinstance(weights, DataFrame):
        top = weights.groupBy("attr").agg(F.max("dt").alias("top"))
        asked = rows.join(top, "attr", "left").withColumn("dt", F.least("gap", "top"))
        rows = asked.join(weights.select("attr", "dt", F.col("p_rec").alias("p")), ["attr", "dt"], "left")
    else:
        order = lambda a, b: F.when(F.col("back"), F.col(a)).otherwise(F.col(b))
        asked = rows.select("attr", F.col("gap").alias("dt"), order("vals", "held").alias("vals"), order("held", "vals").alias("vals2"))
        p = transitions.set_probability(asked.distinct().withColumn("qid", F.struct("attr", "dt", "vals", "vals2")), weights).select("qid.*", "p")
        rows = rows.withColumns({"dt": F.col("gap"), "vals1": order("vals", "held"), "vals2": order("held", "vals")}).drop("vals", "held")
        rows = rows.join(p.withColumnRenamed("vals", "vals1"), ["attr", "dt", "vals1", "vals2"])
    w = F.when(F.col("gap") == 0, 1.0).otherwise(F.coalesce("p", F.lit(0.0)))
    return rows.groupBy("entity_id", "cluster_id").agg((F.sum(w * F.col("sim")) / n_attrs).alias("score")).where(F.col("score") >= theta)


def support_confidence(members: DataFrame) -> DataFrame:
    """(entity_id, cluster_id, conf): without freshness each source counts 1."""
    return members.groupBy("entity_id", "cluster_id").agg(F.countDistinct("source").cast("double").alias("conf"))


def profile_from_records(linked: DataFrame) -> DataFrame:
    """Triples from linked records (entity_id, t, attr, vals): each holds until the next one's time, the last for its own instant."""
    sets = linked.groupBy("entity_id", "attr", "t").agg(F.sort_array(F.array_distinct(F.flatten(F.collect_list("vals")))).alias("vals"))
    end = F.coalesce(F.lead("t").over(Window.partitionBy("entity_id", "attr").orderBy("t")) - 1, F.col("t"))
    return timeline._islands(sets.select("entity_id", "attr", F.col("t").alias("b"), end.cast("int").alias("e"), "vals"))


def static_link(records: DataFrame, profiles: DataFrame, theta: float = 1.0) -> DataFrame:
    """(entity_id, record_id, score): every shared attribute has to be like some value of the profile, whenever it held."""
    held = profiles.select("entity_id", "attr", F.col("vals").alias("held")).distinct()
    sim = F.size(F.array_intersect("vals", "held")) / F.least(F.size("vals"), F.size("held"))
    best = records.join(held, ["entity_id", "attr"]).groupBy("entity_id", "record_id", "attr").agg(F.max(sim).alias("sim"))
    return best.groupBy("entity_id", "record_id").agg(F.min("sim").alias("score")).where(F.col("score") >= theta)
