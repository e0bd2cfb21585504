"""Connected components of a link table, by rounds of joins; nothing is collected to the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, materialise, released


def components(links: DataFrame) -> DataFrame:
    """(node, root) for every node of ``links`` (columns a, b; BIGINT); root is the least node reachable.

    Every round hangs the neighbours of a node below the least node it knows, first its larger
    neighbours, then itself and the smaller ones, until each tree is a star. The number of rounds
    grows with the logarithm of the longest path. An empty table gives an empty result; loops and
    repeated links change nothing.
    """
    edges = materialise(
        links.where("a <> b").select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).distinct()
    )
    state = None
    while True:
        both = edges.select(F.col("hi").alias("u"), F.col("lo").alias("v")).union(edges.select("lo", "hi"))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        larger = both.where("v > u").join(least, "u").where("v <> m").select(F.col("v").alias("hi"), F.col("m").alias("lo"))
        wide = larger.distinct()
        floor = wide.groupBy("hi").agg(F.min("lo").alias("m"))
        below = wide.join(floor, "hi")
        narrow = below.select(F.col("lo").alias("hi"), F.col("m").alias("lo")).where("hi <> lo").union(floor.select("hi", F.col("m").alias("lo")))
        step = materialise(narrow.distinct())
        with released(links.sparkSession):
            now = step.agg(F.count(F.lit(1)), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first()
        forget(edges)
        edges = step
        if now == state:
            break
        state = now
    return edges.select(F.col("hi").alias("node"), F.col("lo").alias("root")).union(
        edges.select(F.col("lo").alias("node"), F.col("lo").alias("root")).distinct()
    )
