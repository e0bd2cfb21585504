"""Per-list score cuts, as bucket numbers that prune partitions and as an exact condition."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.config import UNITS, Config
from ..sources.indexes import ListIndex, slot_of


def cuts(terms: DataFrame, limits: DataFrame, cfg: Config, n_buckets: int, sketch: DataFrame) -> DataFrame:
    """``terms`` with t_hat, divisor (an entry is a candidate if score_u * divisor > t_hat) and the cut's bucket.

    Equi-width edges follow from the bucket number; under other forms the cut's bucket is the lowest whose
    upper edge lies above the cut.
    """
    divisor = F.col("total_weight") if cfg.agg == "wsum" else F.col("m") if cfg.agg == "sum" else F.lit(1).cast("bigint")
    if cfg.hist_form != "equiwidth":
        full = terms.join(limits.select("qid", "t_hat"), "qid").withColumn("divisor", divisor.cast("bigint"))
        edges = sketch.join(F.broadcast(full.select("qid", "list_id", "t_hat", "divisor")), "list_id").where(F.col("ub_u") * F.col("divisor") > F.col("t_hat"))
        lowest = edges.groupBy("qid", "list_id").agg(F.min("bucket").alias("cut_bucket"))
        return full.join(lowest, ["qid", "list_id"], "left").fillna(n_buckets - 1, ["cut_bucket"])
    bucket = F.floor((F.col("t_hat") * n_buckets - 1) / (F.col("divisor") * F.lit(UNITS)))
    return terms.join(limits.select("qid", "t_hat"), "qid").withColumn("divisor", divisor.cast("bigint")).withColumn("cut_bucket", F.greatest(F.lit(0), F.least(F.lit(n_buckets - 1), bucket)).cast("int"))


def above(strict: bool = True) -> Column:
    product = F.col("score_u") * F.col("divisor")
    return product > F.col("t_hat") if strict else product >= F.col("t_hat")


def named(index: ListIndex, wanted: DataFrame, more: list[str] = []) -> DataFrame:
    """Postings of the lists that ``wanted`` (a broadcast frame with list_id) names, further join columns in ``more``.

    The slot of a list is a folder: an equality on it prunes folders while the query runs, as one on the
    bucket does. ``wanted`` holds a row for each list of a query, or for each of a list's buckets.
    """
    slotted = wanted.withColumn("slot", slot_of(F.col("list_id"), index.slots)).where("slot >= 0")
    return index.postings.join(F.broadcast(slotted), ["slot", "list_id", *more]).drop("slot")


def by_item(index: ListIndex, terms: DataFrame) -> DataFrame:
    """Postings of each query's lists, dealt over tasks by item before the join that makes a row for each query.

    What is shuffled is each list once, however many queries name it; totals by query and item then need no further exchange.
    """
    once = named(index, terms.select("list_id").distinct()).select("list_id", "item_id", "score_u", "rnk").repartition("item_id")
    return once.join(F.broadcast(terms), "list_id")


def scan(index: ListIndex, limits: DataFrame) -> DataFrame:
    """Entries from each list's cut bucket upwards.

    The join is on (slot, list_id, bucket) with the wanted buckets written out, at most n rows for a list.
    """
    wanted = limits.withColumn("bucket", F.explode(F.sequence(F.col("cut_bucket"), F.lit(index.n_buckets - 1)))).where("bucket >= 0")
    return named(index, wanted, ["bucket"])
