"""The last step: known and received scores together, and the k best totals."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.config import UNITS, Config
from .explore import combined, rank_totals


def final(terms: DataFrame, parts: list[DataFrame], cfg: Config, most: int) -> DataFrame:
    """(qid, rank, item_id, total_u, total) from score tables (qid, list_id, item_id, score_u), each pair counted once."""
    pairs = parts[0].select("qid", "list_id", "item_id", "score_u")
    for p in parts[1:]:
        pairs = pairs.union(p.select("qid", "list_id", "item_id", "score_u"))
    once = pairs.groupBy("qid", "list_id", "item_id").agg(F.max("score_u").alias("score_u"))
    totals = once.join(F.broadcast(terms), ["qid", "list_id"]).groupBy("qid", "k", "item_id").agg(combined(cfg).alias("total_u"))
    return rank_totals(totals, most).withColumn("total", F.col("total_u") / UNITS)
