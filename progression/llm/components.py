"""Connected components of a link table by alternating stars, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progression.llm.shared import materialise


def components(links: DataFrame) -> DataFrame:
    """``node, root`` of every node in ``links`` (columns ``a, b``, longs): root is the least node reachable.

    Each round joins every node's neighbours to the least of them, first the
    larger ones, then the smaller ones with the node itself. Minima come from
    partial aggregation, so a hub with very many links is no single task; the
    edges of each round are a written table. Rounds go on until none changes an
    edge, which takes a number of them that grows with the logarithm of the
    longest path. Nulls and self-links are ignored.
    """
    edges = links.select("a", "b").where("a <> b").distinct()
    edges = materialise(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")), "edges")

    def checksum(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())

    before = checksum(edges)
    while True:
        both = edges.union(edges.select("v", "u"))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v")
        edges = materialise(small.where("u <> v").distinct(), "edges")
        after = checksum(edges)
        if after == before:
            break
        before = after
    roots = edges.select(F.col("v").alias("node")).distinct()
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).union(roots.select("node", F.col("node").alias("root")))
