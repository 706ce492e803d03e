"""The certain-text substrate: distances, anchored verification, online scan, suffix order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def prefix_distance(p: Column, x: Column) -> Column:
    """Least distance of p from a prefix of x; prefixes beyond twice the pattern can't be nearest."""
    tries = F.transform(F.sequence(F.lit(0), F.least(F.length(x), 2 * F.length(p))), lambda n: F.levenshtein(p, F.substring(x, F.lit(1), n)))
    return F.array_min(tries)


def best_prefix(p: Column, x: Column) -> Column:
    """Length of the shortest prefix at that distance."""
    tries = F.transform(F.sequence(F.lit(0), F.least(F.length(x), 2 * F.length(p))), lambda n: F.levenshtein(p, F.substring(x, F.lit(1), n)))
    return F.element_at(F.transform(F.array(tries), lambda t: (F.array_position(t, F.array_min(t)) - 1).cast("int")), 1)


def scan(texts: DataFrame, patterns: DataFrame) -> DataFrame:
    """Substrings of (doc_id, base) within k edits of (query_id, p, k), every window tried: (query_id, doc_id, start, len, d)."""
    rows = texts.crossJoin(F.broadcast(patterns))
    starts = rows.select("query_id", "p", "k", "doc_id", "base", F.explode(F.sequence(F.lit(0), F.length("base") - 1)).alias("start")).where(F.length("base") > 0)
    m = F.length("p")
    wins = starts.select("query_id", "p", "k", "doc_id", "base", "start", F.explode(F.sequence(F.greatest(F.lit(1), m - F.col("k")), m + F.col("k"))).alias("len")).where(F.col("start") + F.col("len") <= F.length("base"))
    d = F.levenshtein(F.col("p"), F.substring(F.col("base"), F.col("start") + 1, F.col("len")))
    return wins.withColumn("d", d).where(F.col("d") <= F.col("k")).select("query_id", "doc_id", "start", "len", "d")


def two_sided(anchors: DataFrame) -> DataFrame:
    """(..., p, k, offset, piece, base, pos): distances to the left and right of an exact piece, and whether their sum allows a match."""
    left_p = F.reverse(F.substring(F.col("p"), F.lit(1), F.col("offset")))
    right_p = F.expr("substring(p, offset + length(piece) + 1)")
    left_x = F.reverse(F.substring(F.col("base"), F.greatest(F.lit(1), F.col("pos") - F.col("offset") - F.col("k") + 1), F.least(F.col("pos"), F.col("offset") + F.col("k"))))
    right_x = F.expr("substring(base, pos + length(piece) + 1, length(p) - offset - length(piece) + k)")
    return anchors.withColumn("dl", prefix_distance(left_p, left_x)).withColumn("dr", prefix_distance(right_p, right_x)).withColumn("ok", F.col("dl") + F.col("dr") <= F.col("k"))


def occurrences(texts: DataFrame, pieces: DataFrame) -> DataFrame:
    """Every place where a piece of (query_id, p, k, number, offset, piece) stands in (doc_id, base)."""
    rows = texts.crossJoin(F.broadcast(pieces))
    at = F.filter(F.sequence(F.lit(0), F.greatest(F.lit(0), F.length("base") - F.length("piece"))), lambda i: F.substring(F.col("base"), i + 1, F.length("piece")) == F.col("piece"))
    return rows.where(F.col("base").contains(F.col("piece"))).select("*", F.explode(at).alias("pos"))


def suffix_prefixes(texts: DataFrame, width: int) -> DataFrame:
    """(doc_id, pos, prefix, rank) of all suffixes, in the order of their first width letters; equal ones by place."""
    rows = texts.where(F.length("base") > 0).select("doc_id", "base", F.explode(F.sequence(F.lit(0), F.length("base") - 1)).alias("pos")).select("doc_id", "pos", F.substring(F.col("base"), F.col("pos") + 1, F.lit(width)).alias("prefix"))
    # ranks within a leading letter pair, so that the sort is dealt out
    lead = F.substring("prefix", 1, 2)
    return rows.withColumn("rank", F.row_number().over(Window.partitionBy(lead).orderBy("prefix", "doc_id", "pos")))
