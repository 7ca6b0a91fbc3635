"""Mixing sources to target weights by entropy balancing, rounded into whole copies.

Among all document rates between 0 and ``cap`` that meet each source's token target, the ones of least (two-sided)
relative entropy to one copy each are exponentially tilted by document size: rate = cap * logistic(dual * size). The
duals solve a convex problem whose gradient and curvature are sums over documents; each Newton step is
one aggregate over the corpus' (source, size) histogram. Rates become copies by systematic rounding along size, so a
source's total departs from its target by about one document at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .scratch import Scratch, require

SUBS = 256  # buckets that the documents of one source and size are dealt into
WORDS = r"[^\x20\x09-\x0D]+"


def targets(sizes: DataFrame, weights: tuple[float, ...] = (3, 1, 2), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(source, weight, source_size, target) from (source, size).

    Sources by code point, null last, take the weights in turn; ``share`` of all sizes is dealt out by weight, no
    source above ``cap`` times its own size, the excess going to the others. That is one level: in order of capacity
    by weight, sources are full as long as the rest's level is above theirs. One row a source passes through one task here.
    """
    by = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    place = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    by = by.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (place % len(weights) + 1).cast("int")))
    by = by.withColumn("room", F.col("source_size") * cap)
    before = Window.orderBy(F.col("room") / F.col("weight"), F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    by = by.withColumn("level", (F.sum("source_size").over(everything) * share - F.coalesce(F.sum("room").over(before), F.lit(0.0))) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))))
    full = F.col("room") <= F.col("weight") * F.col("level")
    # the first source that is not full sets the level of all behind it
    level = F.min(F.when(~full, F.struct(F.col("room") / F.col("weight"), F.col("source").isNull(), "source", F.col("level").alias("level")))).over(everything)
    return by.select("source", "weight", "source_size", F.when(full, F.col("room")).otherwise(F.col("weight") * level["level"]).alias("target"))


def duals(histogram: DataFrame, aims: DataFrame, scratch: Scratch, cap: float = 2.0, most: int = 200) -> DataFrame:
    """(source, dual) by safeguarded Newton steps; a source at 0 or at its cap has none (null).

    A source's total grows with its dual, so each pass narrows the bracket of its root. Until both ends are known
    a step's reach doubles; afterwards a step that leaves the bracket, or follows one that did not halve the
    error, becomes a bisection. Duals that miss their targets after ``most`` passes are an error.
    """
    part = F.col("target") / (F.col("source_size") * cap)
    open_ = aims.where((F.col("target") > 0) & (part < 1 - 1e-12))
    mean = histogram.groupBy("source").agg((F.sum(F.col("n") * F.col("size") * F.col("size")) / F.sum(F.col("n") * F.col("size"))).alias("mean"))
    none = F.lit(None).cast("double")
    start = open_.join(mean, open_.source.eqNullSafe(mean.source)).select(open_.source, "target", "mean", F.ln(part / (1 - part)).alias("dual"), none.alias("low"), none.alias("high"), F.lit(1.5).alias("reach"), none.alias("last"))
    now = scratch.save(start, "dual0")
    for k in range(1, most + 1):
        x = F.col("size") / F.col("mean")
        p = 1 / (1 + F.exp(-F.col("dual") * x))
        each = histogram.join(now.withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s")))
        sums = each.groupBy("source", "target", "mean", "dual", "low", "high", "reach", "last").agg(F.sum(F.col("n") * F.col("size") * p * cap).alias("got"), F.sum(F.col("n") * F.col("size") * x * p * (1 - p) * cap).alias("slope"))
        sums = sums.withColumn("miss", F.col("target") - F.col("got")).withColumn("off", F.abs("miss") / F.col("target"))
        sums = sums.withColumn("low", F.when(F.col("miss") > 0, F.col("dual")).otherwise(F.col("low"))).withColumn("high", F.when(F.col("miss") <= 0, F.col("dual")).otherwise(F.col("high")))
        reach = F.col("reach")
        newton = F.col("dual") + F.greatest(-reach, F.least(reach, F.col("miss") / F.greatest("slope", F.lit(1e-12))))
        closed = F.col("low").isNotNull() & F.col("high").isNotNull()
        good = (newton > F.col("low")) & (newton < F.col("high")) & (F.col("last").isNull() | (F.col("off") <= 0.5 * F.col("last")))
        dual = F.when(F.col("off") < 1e-9, F.col("dual")).when(closed & ~good, (F.col("low") + F.col("high")) / 2).otherwise(newton)
        moved = sums.select("source", "target", "mean", dual.alias("dual"), "low", "high", F.when(closed, reach).otherwise(2 * reach).alias("reach"), F.col("off").alias("last"))
        now = scratch.save(moved, f"dual{k}")
        scratch.drop(f"dual{k - 1}")
        off = now.agg(F.max("last")).first()[0]
        if off is None or off < 1e-9:
            return now.select("source", "dual", "mean")
    raise ArithmeticError(f"a source misses its target by {off:.3g} of it after {most} passes")


def mix(docs: DataFrame, weights: tuple[float, ...] = (3, 1, 2), share: float = 1.5, cap: int = 2, scratch: Scratch | None = None) -> DataFrame:
    """Per document: source, size (words; null text 0), source_size, target of its source, rate, copies, taken = copies * size.

    Documents of size 0 are never taken. Documents of one source and size are alike; which of them get the further copy
    goes by hash of doc_id. Repeated rows are documents of their own, and so are rows without doc_id. Columns other than
    doc_id, text and source are ignored. An empty table gives an empty one; sources without any word take none.
    """
    scratch = scratch or Scratch(docs.sparkSession, "mixing")
    docs = require(docs, "doc_id", "text", "source")
    size = F.coalesce(F.regexp_count("text", F.lit(WORDS)), F.lit(0)).cast("long")
    sized = scratch.save(docs.select("doc_id", "source", size.alias("size"), F.pmod(F.xxhash64("doc_id"), F.lit(SUBS)).cast("int").alias("sub")), "sized")
    subs = scratch.save(sized.groupBy("source", "size", "sub").agg(F.count("*").alias("m")), "subs")
    histogram = scratch.save(subs.groupBy("source", "size").agg(F.sum("m").alias("n")), "histogram")
    aims = scratch.save(targets(histogram.select("source", (F.col("size") * F.col("n")).alias("size")), weights, share, cap), "targets")
    dual = duals(histogram, aims, scratch, cap).withColumnRenamed("source", "s")

    known = histogram.join(aims.withColumnRenamed("source", "t"), F.col("source").eqNullSafe(F.col("t"))).join(dual, F.col("source").eqNullSafe(F.col("s")), "left")
    tilted = F.when(F.col("size") == 0, 0.0).when(F.col("dual").isNull(), F.when(F.col("target") > 0, float(cap)).otherwise(0.0)).otherwise(cap / (1 + F.exp(-F.col("dual") * F.col("size") / F.col("mean"))))
    rated = known.select("source", "size", "n", "source_size", "target", tilted.alias("rate")).withColumn("whole", F.floor("rate"))
    part = F.col("n") * (F.col("rate") - F.col("whole"))
    along = Window.partitionBy("source").orderBy("size")
    upto = F.sum(part).over(along.rowsBetween(Window.unboundedPreceding, 0))
    upto_before = F.coalesce(F.sum(part).over(along.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    cells = rated.withColumn("further", F.floor(upto + 0.5) - F.floor(upto_before + 0.5))
    cells = cells.select(F.col("source").alias("c_source"), F.col("size").alias("c_size"), "n", "source_size", "target", "rate", "whole", F.least("further", "n").alias("further"))

    same = F.col("source").eqNullSafe(F.col("c_source")) & (F.col("size") == F.col("c_size"))
    within = Window.partitionBy("source", "size").orderBy("sub")
    seen = F.sum("m").over(within.rowsBetween(Window.unboundedPreceding, 0))
    quota = F.floor(F.col("further") * seen / F.col("n")) - F.floor(F.col("further") * (seen - F.col("m")) / F.col("n"))
    shares = subs.join(cells, same).select(F.col("c_source"), F.col("c_size"), F.col("sub").alias("c_sub"), "source_size", "target", "rate", "whole", quota.alias("quota"))
    shares = scratch.save(shares, "shares")
    rank = F.row_number().over(Window.partitionBy("source", "size", "sub").orderBy(F.xxhash64("doc_id", F.lit(3)), "doc_id"))
    ranked = sized.withColumn("rank", rank)
    chosen = ranked.join(shares, same & (F.col("sub") == F.col("c_sub")))
    copies = (F.col("whole") + (F.col("rank") <= F.col("quota")).cast("int")).cast("long")
    return chosen.select("doc_id", "source", "size", "source_size", "target", (copies * F.col("size")).alias("taken"), copies.alias("copies"), "rate")


def op8_entropy_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mix of all documents; rows as ``mix`` defines them."""
    return mix(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("source")
