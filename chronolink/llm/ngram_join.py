"""Exact Jaccard self-join of word n-gram sets by vertical partitioning, and the groups it links.

All n-grams stand in one global order: by the count of their cell in a fixed-size sketch of the whole corpus,
then by hash, so that frequent ones come last. It is cut into fragments: the frequent ones, and the others by hash. Sets of equal n-grams
are one class. Classes that share n-grams within the prefix that the threshold leaves free are candidates;
these are gathered into blocks of similar classes. For each pair of blocks that shares such an n-gram, every
fragment counts the overlaps of its own segments as one small matrix, and the matrices of a pair are summed before
the exact test. No pair of documents is ever a row: a pair of blocks is, and what leaves it is a
spanning forest of the links found.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit as tk
from .graph import components
from .scratch import Scratch, require

BITS = 20
CELLS = 1 << BITS  # of the count sketch; its size does not depend on the corpus
SLOTS = 64
FRAGMENTS = 5  # the last holds the frequent n-grams
BLOCK = 192  # classes a block aims at
SHARED = 3  # n-grams that the prefixes of linked sets share, as each is longer by two than for one
SMALL = 8  # sets below this size have the prefix for one


def _cell(h: np.ndarray) -> np.ndarray:
    return (h >> tk.U(64 - BITS)).astype(np.int64)


def sketch(docs: DataFrame, width: int) -> np.ndarray:
    """How many n-grams of the whole corpus fall into each cell; 8 MB whatever the corpus holds."""
    per = CELLS // SLOTS

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(CELLS, np.int64)
        for batch in batches:
            for part in tk.slices(batch, "text"):
                h, _ = tk.shingles(*tk.raw(part.column("text")), width)
                total += np.bincount(_cell(h), minlength=CELLS)
        yield pa.RecordBatch.from_arrays([pa.array(range(SLOTS), pa.int32()), pa.array([total[k * per : (k + 1) * per].tobytes() for k in range(SLOTS)], pa.binary())], schema=tk.schema_of("slot int, counts binary"))

    def add(key: tuple, tables: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(per, np.int64)
        for t in tables:
            for x in t.column("counts"):
                total += np.frombuffer(x.as_py(), np.int64)
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int32()), pa.array([total.tobytes()], pa.binary())], schema=tk.schema_of("slot int, counts binary"))

    rows = docs.select("text").mapInArrow(count, "slot int, counts binary").groupBy("slot").applyInArrow(add, "slot int, counts binary").collect()
    out = np.zeros(CELLS, np.int64)
    for r in rows:
        out[r.slot * per : (r.slot + 1) * per] = np.frombuffer(r.counts, np.int64)
    return out


class Order:
    """The global order of n-grams, from the sketch."""

    def __init__(self, counts: np.ndarray):
        mean = counts.mean()
        self.counts = counts
        self.frequent = counts > mean + 6 * np.sqrt(mean) + 8

    def sort(self, h: np.ndarray) -> np.ndarray:
        """Of hashes that are sorted already."""
        return h[np.argsort(self.counts[_cell(h)], kind="stable")]

    def fragment(self, h: np.ndarray) -> np.ndarray:
        out = ((h >> tk.U(32)) * tk.U(FRAGMENTS - 1) >> tk.U(32)).astype(np.int64)
        out[self.frequent[_cell(h)]] = FRAGMENTS - 1
        return out


def _sets(part: pa.RecordBatch, width: int) -> Iterator[tuple[int, np.ndarray, int]]:
    """Position in the part, distinct n-grams, class of each text."""
    h, at = tk.shingles(*tk.raw(part.column("text")), width)
    for i in range(len(at) - 1):
        own = np.unique(h[at[i] : at[i + 1]])
        both = np.array([(tk.mix(own + tk.U(0x51ED270B0A1F39C1))).sum(dtype=tk.U) + tk.U(len(own))], tk.U)
        yield i, own, int(tk.mix(both).view(np.int64)[0])


def jaccard_groups(docs: DataFrame, width: int = 5, percent: int = 75, scratch: Scratch | None = None) -> DataFrame:
    """Per document its number of distinct n-grams, its class and the smallest doc_id reachable by links.

    Two documents link when 100 * |intersection| >= percent * |union|. Words are runs of bytes other than space and 9
    to 13, A-Z lower-cased; a text with fewer words than ``width`` has its whole sequence as its one n-gram. Null,
    empty and blank texts have none, and link with nothing, not even each other. A null doc_id is kept, as
    its own component (null), and links with nothing. Rows with the same doc_id count as one node. Columns other
    than doc_id and text are ignored. An empty table gives an empty one.

    Returns doc_id, n_shingles, component_id, class_id (the smallest doc_id with the same set), n_class (documents of
    that class), n_links (other documents that it links with).
    """
    spark = docs.sparkSession
    docs = require(docs, "doc_id", "text").withColumn("doc_id", F.col("doc_id").cast("long"))
    scratch = scratch or Scratch(spark, "ngram-join")
    order = spark.sparkContext.broadcast(Order(sketch(docs, width)))

    def prefixes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            for part in tk.slices(batch, "text"):
                ids, n, cls, pre = part.column("doc_id"), [], [], []
                for _, own, c in _sets(part, width):
                    n.append(len(own))
                    cls.append(c)
                    if len(own) and c not in seen:
                        seen.add(c)
                        free = len(own) - -(-len(own) * percent // 100) + (SHARED if len(own) >= SMALL else 1)
                        pre.append(order.value.sort(own)[:free].view(np.int64))
                    else:
                        pre.append(None)
                if len(seen) > 200_000:  # a set of this task alone; forgetting only repeats rows
                    seen.clear()
                yield pa.RecordBatch.from_arrays([ids, pa.array(n, pa.int64()), pa.array(cls, pa.int64()), pa.array(pre, pa.list_(pa.int64()))], schema=tk.schema_of("doc_id long, n_shingles long, class_id long, prefix array<long>"))

    fields = "doc_id long, n_shingles long, class_id long, prefix array<long>"
    both = scratch.save(docs.mapInArrow(prefixes, fields), "prefixes")
    base = scratch.save(both.drop("prefix"), "sizes")
    classes = scratch.save(base.where("n_shingles > 0 and doc_id is not null").groupBy("class_id").agg(F.min("doc_id").alias("doc_id"), F.max("n_shingles").alias("n"), F.count("*").alias("n_class")), "classes")
    blocks, pairs = _candidates(both, classes, percent, scratch)
    scratch.drop("prefixes", "shared", "candidates")
    scratch.tidy()
    links = scratch.save(_links(docs, order, blocks, pairs, width, percent, scratch), "links")
    found = components(links.where("v is not null").select("u", "v"), scratch)
    degree = links.where("v is null").groupBy(F.col("u").alias("node")).agg(F.sum("links").alias("links"))
    of_class = classes.join(found.join(degree, "node", "left"), F.col("doc_id") == F.col("node"), "left")
    of_class = of_class.select("class_id", F.col("doc_id").alias("first"), F.coalesce("component", "doc_id").alias("component"), "n_class", (F.col("n_class") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"))
    out = base.select("doc_id", "n_shingles", "class_id").join(of_class, "class_id", "left")
    alone = (F.col("n_shingles") == 0) | F.col("doc_id").isNull()
    own = lambda c: F.when(alone, F.col("doc_id")).otherwise(F.col(c))
    count = lambda c, empty: F.when(alone, F.lit(empty)).otherwise(F.col(c)).cast("long").alias(c)
    return out.select("doc_id", "n_shingles", own("component").alias("component_id"), own("first").alias("class_id"), count("n_class", 1), count("n_links", 0))


def _candidates(both: DataFrame, classes: DataFrame, percent: int, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """Classes in blocks, and the pairs of blocks in which classes of fitting sizes share a prefix n-gram."""
    tokens = both.select(F.explode("prefix").alias("token"), "class_id")
    shared = tokens.groupBy("token").count().where("count > 1")
    cand = scratch.save(tokens.join(shared.hint("merge"), "token").select("token", "class_id", "count").distinct(), "shared")
    # a token of one class only came from copies in several tasks
    real = cand.groupBy("token").agg(F.min("class_id").alias("a"), F.max("class_id").alias("b"), F.count("*").alias("m")).where("a <> b").select("token", "m")
    cand = cand.join(real.hint("merge"), "token").join(classes.select("class_id", "n").hint("merge"), "class_id")
    # SHARED n-grams may be asked only of sets whose every partner has the longer prefix too
    enough = cand.groupBy("class_id").agg(F.count("*").alias("k"), F.first("n").alias("n")).where((F.col("k") >= SHARED) | (F.ceil(F.col("n") * percent / 100) < SMALL)).select("class_id")
    cand = scratch.save(cand.join(enough, "class_id").select("token", "class_id", "m"), "candidates")
    del tokens, shared, real, enough
    scratch.tidy()
    home = cand.groupBy("class_id").agg(F.max_by("token", F.struct("m", "token")).alias("home"))
    sizes = home.groupBy("home").agg(F.ceil(F.count("*") / BLOCK).alias("parts"))
    # linked sets are at most one step of this scale apart
    scale = F.floor(F.ln("n") / math.log(100 / percent) + 1e-9)
    blocks = home.join(sizes, "home").join(classes, "class_id").withColumn("scale", scale)
    blocks = scratch.save(blocks.select("class_id", F.xxhash64("home", "scale", F.pmod(F.xxhash64("class_id"), F.col("parts"))).alias("block"), "scale", "doc_id", "n", "n_class"), "blocks")
    lists = cand.join(blocks.select("class_id", "block", "scale"), "class_id").groupBy("token", "block", "scale").agg((F.count("*") > 1).alias("several"))
    near = "x.token = y.token and abs(x.scale - y.scale) <= 1 and (x.block < y.block or x.block = y.block and x.several)"
    small = math.floor(math.log(SMALL - 1) / math.log(100 / percent) + 1e-9)
    met = lists.alias("x").join(lists.alias("y"), F.expr(near)).groupBy(F.col("x.block").alias("a"), F.col("y.block").alias("b")).agg(F.count("*").alias("k"), F.min(F.least("x.scale", "y.scale")).alias("scale"))
    pairs = scratch.save(met.where((F.col("k") >= SHARED) | (F.col("scale") <= small)).select("a", "b"), "pairs")
    needed = pairs.select(F.col("a").alias("block")).union(pairs.select(F.col("b").alias("block"))).distinct()
    return blocks.join(needed, "block"), pairs



def _links(docs: DataFrame, order, blocks: DataFrame, pairs: DataFrame, width: int, percent: int, scratch: Scratch) -> DataFrame:
    """(u, v, links): edges between the first documents of linked classes, a spanning forest for each pair of blocks; and
    with a null v how many documents of that pair's other classes link with u's class. A pair of classes meets once.
    """

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tk.slices(batch, "text"):
                rows: list[tuple] = []
                block, where, mine = (part.column(c).to_pylist() for c in ("block", "place", "class_id"))
                for i, own, c in _sets(part, width):
                    if c != mine[i]:  # another text under the same doc_id
                        continue
                    f = order.value.fragment(own)
                    rows += [(block[i], k, where[i], own[f == k].view(np.int64)) for k in np.unique(f).tolist()]
                cols = list(zip(*rows, strict=True)) or [[], [], [], []]
                yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int32()), pa.array(cols[2], pa.int64()), pa.array(cols[3], pa.list_(pa.int64()))], schema=tk.schema_of("block long, frag int, place long, seg array<long>"))

    member = blocks.groupBy("block").agg(F.sort_array(F.collect_list(F.struct("doc_id", "n", "class_id", "n_class"))).alias("m"))
    member = scratch.save(member.select("block", F.col("m.doc_id").alias("ids"), F.col("m.n").alias("sizes"), F.col("m.class_id").alias("classes"), F.col("m.n_class").alias("copies")), "members")
    placed = member.select("block", F.posexplode(F.arrays_zip("ids", "classes")).alias("place", "x"))
    sets = docs.join(placed.select("block", F.col("place").cast("long").alias("place"), "x.*").withColumnRenamed("ids", "doc_id").hint("merge"), "doc_id").select("text", "block", "place", F.col("classes").alias("class_id")).mapInArrow(segments, "block long, frag int, place long, seg array<long>")
    packs = sets.groupBy("block", "frag").agg(F.array_distinct(F.collect_list(F.struct("place", "seg"))).alias("items"))
    packs = scratch.save(packs.join(member.select("block", F.size("ids").alias("k")), "block").select("block", "frag", "k", F.transform("items", lambda x: x["place"]).alias("place"), F.transform("items", lambda x: F.size(x["seg"]).cast("long")).alias("length"), F.flatten(F.transform("items", lambda x: x["seg"])).alias("grams")), "packs")
    del sets
    scratch.tidy()

    left = packs.select([F.col(c).alias(f"{c}_a") for c in packs.columns])
    right = packs.select([F.col(c).alias(f"{c}_b") for c in packs.columns])
    fields = "a long, b long, overlap binary"

    def overlaps(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                x = {k: batch.column(k)[i] for k in batch.schema.names}
                side = []
                for s in "ab":
                    owner = np.repeat(np.asarray(x[f"place_{s}"].values), np.asarray(x[f"length_{s}"].values))
                    side.append((np.asarray(x[f"grams_{s}"].values), owner, x[f"k_{s}"].as_py()))
                total = _matrix(*side)
                yield pa.RecordBatch.from_arrays([pa.array([x["a"].as_py()]), pa.array([x["b"].as_py()]), pa.array([total.tobytes()], pa.binary())], schema=tk.schema_of(fields))

    parts = pairs.join(left.hint("merge"), F.col("a") == F.col("block_a")).join(right.hint("merge"), (F.col("b") == F.col("block_b")) & (F.col("frag_a") == F.col("frag_b"))).mapInArrow(overlaps, fields)

    def add(key: tuple, tables: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = 0
        for t in tables:
            for x in t.column("overlap"):
                total = total + np.frombuffer(x.as_buffer(), np.int32)
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()]), pa.array([key[1].as_py()]), pa.array([total.tobytes()], pa.binary())], schema=tk.schema_of(fields))

    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = {k: batch.column(k) for k in batch.schema.names}
            rows: list[tuple] = []
            for i in range(batch.num_rows):
                ids_a, ids_b, n_a, n_b, copies_a, copies_b = (np.asarray(x[c][i].values, np.int64) for c in ("ids_a", "ids_b", "sizes_a", "sizes_b", "copies_a", "copies_b"))
                both = np.frombuffer(x["overlap"][i].as_buffer(), np.int32).reshape(len(ids_a), len(ids_b)).astype(np.int64)
                linked = 100 * both >= percent * (n_a[:, None] + n_b[None, :] - both)
                sides = [(ids_a, linked, copies_b), (ids_b, linked.T, copies_a)]
                if x["a"][i] == x["b"][i]:
                    np.fill_diagonal(linked, False)
                    sides = sides[:1]
                u, v = np.nonzero(linked)
                rows += [(p, q, None) for p, q in _forest(ids_a[u], ids_b[v])]
                for ids, yes, copies in sides:
                    k = yes @ copies
                    rows += [(p, None, q) for p, q in zip(ids[k > 0].tolist(), k[k > 0].tolist(), strict=True)]
            cols = list(zip(*rows, strict=True)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], schema=tk.schema_of("u long, v long, links long"))

    summed = parts.groupBy("a", "b").applyInArrow(add, fields)
    side = lambda k: member.select(F.col("block").alias(k), *[F.col(c).alias(f"{c}_{k}") for c in ("ids", "sizes", "copies")])
    return summed.join(side("a"), "a").join(side("b"), "b").mapInArrow(decide, "u long, v long, links long")


def _matrix(a: tuple, b: tuple) -> np.ndarray:
    """Shared n-grams of each member of one block with each of the other, by products of 0/1 matrices in strips."""
    (grams_a, own_a, k_a), (grams_b, own_b, k_b) = a, b
    common = np.intersect1d(grams_a, grams_b)
    total = np.zeros((k_a, k_b), np.int32)
    for s in range(0, len(common), 2048):
        strip = common[s : s + 2048]
        sides = []
        for grams, own, k in ((grams_a, own_a, k_a), (grams_b, own_b, k_b)):
            at = np.minimum(np.searchsorted(strip, grams), len(strip) - 1)
            hit = strip[at] == grams
            x = np.zeros((k, len(strip)), np.float32)
            x[own[hit], at[hit]] = 1
            sides.append(x)
        total += np.rint(sides[0] @ sides[1].T).astype(np.int32)
    return total


def _forest(u: np.ndarray, v: np.ndarray) -> list[tuple[int, int]]:
    """Edges that join what was apart: the same components with fewer rows than nodes."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while (p := parent.setdefault(x, x)) != x:
            parent[x] = x = parent[p]
        return x

    kept = []
    for x, y in zip(u.tolist(), v.tolist(), strict=True):
        if x != y and (p := root(x)) != (q := root(y)):
            parent[max(p, q)] = min(p, q)
            kept.append((x, y))
    return kept


def op6_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicate groups of all documents at 0.75 on five-word shingles; rows as ``jaccard_groups`` defines them."""
    return jaccard_groups(spark.read.parquet(f"{sf_dir}/documents.parquet"))
