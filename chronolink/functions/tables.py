"""Table functions for use from SQL, in lateral joins."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


class TriplePairs:
    """Each pair of a sequence's triples, one with itself included, and the time differences it can account for."""

    def eval(self, seq: list) -> Iterator[tuple[int, int, int, int, int, int]]:
        triples = sorted((x["b"], x["e"]) for x in seq or [])
        for i, (b, e) in enumerate(triples):
            for b2, e2 in triples[i:]:
                low, high = max(1, b2 - e), e2 - b
                if low <= high:
                    yield b, e, b2, e2, low, high


def register(spark: SparkSession) -> None:
    """Makes triple_pairs(array<struct<b int, e int>>) known to the session's SQL."""
    spark.udtf.register("triple_pairs", udtf(TriplePairs, returnType="b int, e int, b2 int, e2 int, low int, high int"))
