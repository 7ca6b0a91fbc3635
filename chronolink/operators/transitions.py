"""Value-to-value transition counts after any time difference, and the probabilities they give."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import timeline

PAIR = ["attr", "dt", "v", "v2"]


def dt_range(b: Column, e: Column, b2: Column, e2: Column) -> tuple[Column, Column]:
    """Least and largest positive time difference between an instant of [b, e] and one of [b2, e2], b <= b2."""
    return F.greatest(F.lit(1), b2 - e), e2 - b


def overlap_count(b: Column, e: Column, b2: Column, e2: Column, dt: Column) -> Column:
    """How many instants t of [b, e] have t + dt in [b2, e2]; below 1 where there are none."""
    return F.least(e, e2 - dt) - F.greatest(b, b2 - dt) + 1


def count_by_window(profiles: DataFrame) -> DataFrame:
    """Straight from the definition: every instant against every later one of the same sequence."""
    facts = timeline.to_facts(profiles)
    later = facts.select(*timeline.KEY, F.col("t").alias("t2"), F.col("value").alias("v2"))
    pairs = facts.join(later, timeline.KEY).where("t2 > t")
    return pairs.groupBy("attr", (F.col("t2") - F.col("t")).alias("dt"), F.col("value").alias("v"), "v2").agg(F.count("*").alias("n"))


def _triple_pairs(profiles: DataFrame, folded: bool = False) -> DataFrame:
    """(attr, b, e, vals, b2, e2, vals2) for all triples and itself or a later one of the sequence."""
    if folded:  # one shuffle; a sequence has at most as many triples as its lifespan has instants
        seq = profiles.groupBy(*timeline.KEY).agg(F.sort_array(F.collect_list(F.struct("b", "e", "vals"))).alias("seq"))
        one = seq.select("attr", "seq", F.posexplode("seq").alias("i", "x"))
        two = one.select("attr", "x", F.explode(F.slice("seq", F.col("i") + 1, F.size("seq") - F.col("i"))).alias("y"))
        return two.select("attr", "x.b", "x.e", "x.vals", F.col("y.b").alias("b2"), F.col("y.e").alias("e2"), F.col("y.vals").alias("vals2"))
    other = profiles.select(*timeline.KEY, F.col("b").alias("b2"), F.col("e").alias("e2"), F.col("vals").alias("vals2"))
    return profiles.join(other, timeline.KEY).where("b <= b2").drop("entity_id")


def count_by_intervals(profiles: DataFrame, folded: bool = False) -> DataFrame:
    """From pairs of triples, whose share at each difference has a closed form."""
    b, e, b2, e2, dt = (F.col(c) for c in ("b", "e", "b2", "e2", "dt"))
    low, high = dt_range(b, e, b2, e2)
    rows = _triple_pairs(profiles, folded).where(low <= high).withColumn("dt", F.explode(F.sequence(low, high)))
    rows = rows.select("attr", "dt", overlap_count(b, e, b2, e2, dt).cast("long").alias("k"), F.explode("vals").alias("v"), "vals2")
    return rows.select("attr", "dt", "k", "v", F.explode("vals2").alias("v2")).groupBy(*PAIR).agg(F.sum("k").alias("n"))


def difference_points(profiles: DataFrame, folded: bool = False) -> DataFrame:
    """(attr, v, v2, at, s): a pair's count over dt is a trapezoid, so four signed points of its second difference say it all.

    Points are sums over sequences: those of new entities are simply added.
    """
    n, m = F.col("e") - F.col("b") + 1, F.col("e2") - F.col("b2") + 1
    d0 = F.col("b2") - F.col("e")
    points = F.array(*[F.struct(at.cast("int").alias("at"), F.lit(s).alias("s")) for at, s in ((d0, 1), (d0 + n, -1), (d0 + m, -1), (d0 + n + m, 1))])
    rows = _triple_pairs(profiles, folded).select("attr", F.explode("vals").alias("v"), "vals2", points.alias("p"))
    rows = rows.select("attr", "v", F.explode("vals2").alias("v2"), "p").select("attr", "v", "v2", F.inline("p"))
    return rows.groupBy("attr", "v", "v2", "at").agg(F.sum("s").cast("long").alias("s"))


def counts_from_points(points: DataFrame) -> DataFrame:
    """Sums the second differences up twice; between two points the count is a straight line."""
    w = Window.partitionBy("attr", "v", "v2").orderBy("at")
    run = points.groupBy("attr", "v", "v2", "at").agg(F.sum("s").alias("s")).withColumn("slope", F.sum("s").over(w)).withColumn("next", F.lead("at").over(w))
    run = run.withColumn("base", F.coalesce(F.sum(F.col("slope") * (F.col("next") - F.col("at"))).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    run = run.where("next is not null and next > 1").withColumn("dt", F.explode(F.sequence(F.greatest(F.lit(1), F.col("at")), F.col("next") - 1)))
    return run.select(*PAIR, (F.col("base") + F.col("slope") * (F.col("dt") - F.col("at") + 1)).cast("long").alias("n")).where("n > 0")


def count_transitions(profiles: DataFrame, strategy: str = "differences") -> DataFrame:
    """(attr, dt, v, v2, n) by strategy: window, intervals, array (folded sequences) or differences."""
    if strategy == "differences":
        return counts_from_points(difference_points(profiles))
    return {"window": count_by_window, "intervals": count_by_intervals, "array": lambda p: count_by_intervals(p, True)}[strategy](profiles)


def merge_counts(old: DataFrame, delta: DataFrame) -> DataFrame:
    return old.unionByName(delta).groupBy(*PAIR).agg(F.sum("n").alias("n"))


@dataclass
class TransitionModel:
    """pairs: seen transitions; rows and cols: what is known of a value as origin and as end; totals by dt; bounds by attribute."""

    pairs: DataFrame
    rows: DataFrame
    cols: DataFrame
    totals: DataFrame
    bounds: DataFrame


def derive(counts: DataFrame, bounds: DataFrame, rare: DataFrame | None = None) -> TransitionModel:
    """Probabilities from counts. Values in ``rare`` (attr, value) are treated as never seen: only the totals know them."""
    at = ["attr", "dt"]
    all_rows = counts.groupBy(*at, "v").agg(F.sum("n").alias("row_n"))
    pairs = counts.join(all_rows, [*at, "v"]).withColumn("p", F.col("n") / F.col("row_n"))
    same = F.col("v") == F.col("v2")
    totals = pairs.groupBy(*at).agg(
        F.sum("n").alias("total_n"), F.sum(F.when(same, F.col("n")).otherwise(0)).alias("diag_n"),
        F.sum(F.when(~same, F.col("n")).otherwise(0)).alias("off_n"), F.sum(F.when(~same, F.col("p") * F.col("n")).otherwise(0.0)).alias("e_off"),
    )
    totals = totals.withColumn("p_same", F.col("diag_n") / F.col("total_n")).withColumn("p_diff", F.coalesce(F.try_divide("e_off", "off_n"), F.lit(0.0)))
    cols = counts.groupBy(*at, "v2").agg(F.sum("n").alias("col_n")).join(totals.select(*at, "total_n"), at)
    cols = cols.select(*at, "v2", "col_n", (F.col("col_n") / F.col("total_n")).alias("p_prior"))
    if rare is not None:
        gone = rare.select("attr", F.col("value").alias("v"))
        gone2 = rare.select("attr", F.col("value").alias("v2"))
        pairs = pairs.join(gone, ["attr", "v"], "left_anti").join(gone2, ["attr", "v2"], "left_anti")
        cols = cols.join(gone2, ["attr", "v2"], "left_anti")
    rows = pairs.groupBy(*at, "v").agg(F.first("row_n").alias("row_n"), F.min("p").alias("min_p"))
    return TransitionModel(pairs.select(*PAIR, "n", "p"), rows, cols, totals, bounds)


def lookup(queries: DataFrame, model: TransitionModel, unseen_cap: str | None = None, empty: str = "zero") -> DataFrame:
    """Adds p and rule to rows with (attr, dt, v, v2): zero, seen, or which of the unseen cases applied.

    A difference of 0 is certain; one of the attribute's longest lifespan or more counts as one less than that. An
    empty table gives 0, or with ``empty='nearest'`` leaves the word to the closest smaller difference that has data.
    ``unseen_cap='half_min'`` halves the least seen probability, so that an unseen transition never is as likely
    as a seen one.
    """
    at = ["attr", "k"]
    key = lambda df: df.withColumnRenamed("dt", "k")
    q = queries.join(model.bounds, "attr", "left").withColumn("k", F.least("dt", F.col("max_lifespan") - 1))
    if empty == "nearest":  # one short list an attribute: its differences are fewer than its longest lifespan
        known = model.totals.groupBy("attr").agg(F.collect_list("dt").alias("known"))
        q = q.join(F.broadcast(known), "attr", "left").withColumn("k", F.coalesce(F.array_max(F.filter("known", lambda d: d <= F.col("k"))), "k"))
    q = q.join(key(model.pairs).select(*at, "v", "v2", F.col("p").alias("p_seen")), [*at, "v", "v2"], "left")
    q = q.join(key(model.rows).select(*at, "v", "min_p"), [*at, "v"], "left").join(key(model.cols).select(*at, "v2", "p_prior"), [*at, "v2"], "left")
    q = q.join(key(model.totals).select(*at, "p_same", "p_diff"), at, "left")
    least = F.col("min_p") / 2 if unseen_cap == "half_min" else F.col("min_p")
    seen, origin, end, same = F.col("p_seen").isNotNull(), F.col("min_p").isNotNull(), F.col("p_prior").isNotNull(), F.col("v") == F.col("v2")
    steps = [(F.col("dt") == 0, F.lit(1.0), "zero"), (seen, F.col("p_seen"), "seen"), (origin & end, least, "case1"), (origin, least, "case2"), (end, F.col("p_prior"), "case3"), (same, F.col("p_same"), "case4_same"), (~same, F.col("p_diff"), "case4_diff")]
    p, rule = F.when(*steps[0][:2]), F.when(steps[0][0], steps[0][2])
    for when, value, name in steps[1:]:
        p, rule = p.when(when, value), rule.when(when, name)
    return q.select(*queries.columns, F.coalesce(p, F.lit(0.0)).alias("p"), rule.alias("rule"))


def set_probability(queries: DataFrame, model: TransitionModel) -> DataFrame:
    """(qid, p) of rows (qid, attr, dt, vals, vals2): each later value by its likeliest origin, then the mean."""
    each = queries.select("qid", "attr", "dt", F.explode("vals").alias("v"), "vals2").select("qid", "attr", "dt", "v", F.explode("vals2").alias("v2"))
    known = lookup(each.select(*PAIR).distinct(), model).drop("rule")
    best = each.join(known, PAIR).groupBy("qid", "v2").agg(F.max("p").alias("p"))
    return best.groupBy("qid").agg(F.avg("p").alias("p"))


def interval_probability(queries: DataFrame, model: TransitionModel) -> DataFrame:
    """(qid, p) of rows (qid, attr, b, e, vals, b2, e2, vals2): the mean over all pairs of instants.

    Pairs are counted by signed difference in closed form, and all differences beyond the model's reach are one; a
    negative one asks for the way back. So the work follows the sum of the lengths, not their product.
    """
    d = F.col("d")
    rows = queries.join(model.bounds, "attr", "left").withColumn("d", F.explode(F.sequence(F.col("b2") - F.col("e"), F.col("e2") - F.col("b"))))
    rows = rows.withColumn("w", overlap_count(F.col("b"), F.col("e"), F.col("b2"), F.col("e2"), d))
    far = F.coalesce(F.col("max_lifespan") - 1, F.lit(0))
    dt = F.when(d == 0, 0).otherwise(F.least(F.abs(d), F.greatest(far, F.lit(1))))
    rows = rows.groupBy("qid", "attr", "vals", "vals2", (d < 0).alias("back"), dt.alias("dt")).agg(F.sum("w").alias("w"))
    asked = rows.select("attr", "dt", "w", F.col("qid").alias("q"), "back", F.when(F.col("back"), F.col("vals2")).otherwise(F.col("vals")).alias("vals"), F.when(F.col("back"), F.col("vals")).otherwise(F.col("vals2")).alias("vals2"))
    sets = asked.select("attr", "dt", "vals", "vals2").distinct().withColumn("qid", F.struct("attr", "dt", "vals", "vals2"))
    p = set_probability(sets, model).select("qid.*", "p")
    return asked.join(p, ["attr", "dt", "vals", "vals2"]).groupBy(F.col("q").alias("qid")).agg((F.sum(F.col("p") * F.col("w")) / F.sum("w")).alias("p"))


def transition_report(model: TransitionModel, attr: str, dts: list[int]) -> DataFrame:
    """Rows (v, v2) by columns dt_3, dt_5 and so on."""
    chosen = model.pairs.where((F.col("attr") == attr) & F.col("dt").isin(dts))
    wide = chosen.groupBy("v", "v2").pivot("dt", dts).agg(F.first("p"))
    return wide.select("v", "v2", *[F.col(str(d)).alias(f"dt_{d}") for d in dts])


def category_transitions(counts: DataFrame, taxonomy: DataFrame) -> DataFrame:
    """Probability by category of origin and end, and whether the value itself stays; (attr, dt, c, c2, same, n, p)."""
    one = taxonomy.select("attr", F.col("value").alias("v"), F.col("category").alias("c"))
    two = taxonomy.select("attr", F.col("value").alias("v2"), F.col("category").alias("c2"))
    rows = counts.join(one, ["attr", "v"]).join(two, ["attr", "v2"])
    sums = rows.groupBy("attr", "dt", "c", "c2", (F.col("v") == F.col("v2")).alias("same")).agg(F.sum("n").alias("n"))
    return sums.withColumn("p", F.col("n") / F.sum("n").over(Window.partitionBy("attr", "dt", "c")))


def recurrence_contrast(model: TransitionModel) -> DataFrame:
    """A value's own recurrence beside that of all values together."""
    own = model.pairs.where("v = v2").select("attr", "dt", "v", F.col("p").alias("p_own"))
    return own.join(model.totals.select("attr", "dt", F.col("p_same").alias("p_all")), ["attr", "dt"])
