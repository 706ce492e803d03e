"""Connected components of links that are themselves a table: star contraction with shared-folder cuts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import split_join, stored

MAX_ROUNDS = 60


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.shiftright(F.xxhash64("a", "b"), 20))).first())


def components(edges: DataFrame) -> DataFrame:
    """(a, root): root is the smallest node that a reaches; for every node with a link, roots included only as values.

    Each round hangs every neighbour on the smallest node near it, first the larger neighbours, then the smaller
    ones; paths halve from round to round. A minimum is taken with map-side combining, and the few nodes with very many
    links get it by broadcast, so they are no hot groups.
    """
    edges = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    before = _state(edges)
    for _ in range(MAX_ROUNDS):
        ways = _both_ways(edges)
        least = ways.groupBy("a").agg(F.min("b").alias("m"), F.count(F.lit(1)).alias("n")).select("a", F.least("a", "m").alias("m"), "n")
        larger = split_join(ways.where("b > a"), least, "a", 2 * before[0]).select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        # every edge now points from the larger to the smaller node
        larger = stored(larger, "links-down")
        least = larger.groupBy("a").agg(F.min("b").alias("m"), F.count(F.lit(1)).alias("n"))
        smaller = split_join(larger, least, "a", 2 * before[0]).select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").union(least.select("a", F.col("m").alias("b")))
        edges = stored(smaller.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
        now = _state(edges)
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return edges.select("a", F.col("b").alias("root"))
