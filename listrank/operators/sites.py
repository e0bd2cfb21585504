"""Which site answers for a list that several sites hold, and what its maps cost when they are packed."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import family_hash
from ..plans.config import Config
from ..plans.optimizer import cell_bits

#: Hash function of the family that spreads queries over replicas.
ROUTE = 6


def pick_replica(site_map: DataFrame, queries: DataFrame, how: str = "first") -> DataFrame:
    """(qid, list_id, site_id, replica): one holder for each list of each query.

    ``site_map`` has (list_id, site_id, replica). "first" takes the lowest replica; "hash" spreads the
    queries over all holders, so that no site answers every query of a popular list.
    """
    holders = site_map.groupBy("list_id").agg(F.array_sort(F.collect_set(F.struct("replica", "site_id"))).alias("holders"))
    asked = queries.select("qid", "list_id").distinct().join(holders, "list_id")
    nth = F.lit(0) if how == "first" else family_hash(F.col("qid").cast("bigint"), ROUTE, F.size("holders").cast("bigint"))
    return asked.withColumn("one", F.get("holders", nth.cast("int"))).select("qid", "list_id", "one.site_id", "one.replica")


def coordinators(queries: DataFrame, sites: int) -> DataFrame:
    """(qid, site_id): the site that coordinates a query; another for each query, so that no site coordinates all."""
    return queries.select("qid").distinct().withColumn("site_id", family_hash(F.col("qid").cast("bigint"), ROUTE, F.lit(sites).cast("bigint")))


def map_bytes(marks: DataFrame, lengths: DataFrame, cfg: Config, n_buckets: int) -> DataFrame:
    """(qid, list_id, marks, plain, entropy, sparse): bytes of a list's map as it is, at the entropy of its density, as positions.

    Under bucket maps both packed forms carry the bucket number of every mark besides.
    """
    each = cell_bits(n_buckets, cfg.map_kind)
    number = each if cfg.map_kind == "bucket" else 0
    rows = marks.groupBy("qid", "list_id").agg(F.count(F.lit(1)).alias("marks")).join(F.broadcast(lengths.select("qid", "b")), "qid")
    p = F.col("marks") / F.col("b")

    def part(x: Column) -> Column:
        return F.when((x > 0) & (x < 1), -x * F.log2(x)).otherwise(0.0)

    return rows.select(
        "qid", "list_id", "marks",
        (F.col("b") * each / 8).alias("plain"),
        ((F.col("b") * (part(p) + part(1 - p)) + F.col("marks") * number) / 8).alias("entropy"),
        (F.col("marks") * (F.ceil(F.log2(F.col("b").cast("double"))) + number) / 8).alias("sparse"),
    )
