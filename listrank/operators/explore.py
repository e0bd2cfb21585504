"""Round one: local top entries, imputed missing scores, and the estimate of the k-th total."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.config import Config
from ..sources.indexes import ListIndex
from .cut import named
from .sketch import average, probe


def bind(queries: DataFrame, sketch: DataFrame) -> DataFrame:
    """(qid, k, list_id, weight, m, total_weight): the existing lists of each query, each once; a batch is small and broadcast."""
    wanted = queries.groupBy("qid", "list_id").agg(F.max("k").alias("k"), F.max("weight").cast("bigint").alias("weight"))
    there = wanted.join(sketch.select("list_id").distinct(), "list_id", "left_semi")
    sums = there.groupBy("qid").agg(F.count(F.lit(1)).alias("m"), F.sum("weight").alias("total_weight"))
    return there.join(sums, "qid").select("qid", "k", "list_id", "weight", "m", "total_weight")


def combined(cfg: Config, score: str = "score_u") -> Column:
    """An item's total from its (weighted) scores in a query's lists; needs weight and m in the group."""
    if cfg.agg == "sum":
        return F.sum(score)
    if cfg.agg == "wsum":
        return F.sum(F.col("weight") * F.col(score))
    if cfg.agg == "max":
        return F.max(score)
    return F.when(F.count(F.lit(1)) == F.max("m"), F.min(score)).otherwise(0).cast("bigint")


def rank_totals(totals: DataFrame, most: int) -> DataFrame:
    """(qid, rank, item_id, total_u): the k best totals of each query, ties by item.

    ``most`` is the batch's largest k. As a literal bound it lets every task keep its own ``most`` best rows
    of a query before any are shuffled (up to ``spark.sql.optimizer.windowGroupLimitThreshold``).
    """
    order = Window.partitionBy("qid").orderBy(F.col("total_u").desc(), "item_id")
    best = totals.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= most)
    return best.where(F.col("rank") <= F.col("k")).where("total_u > 0").select("qid", "rank", "item_id", "total_u")


def top_entries(index: ListIndex, sketch: DataFrame, terms: DataFrame, most: int) -> DataFrame:
    """(qid, list_id, item_id, score_u, ...) of each list's k best entries.

    They lie in the buckets that fewer than ``most`` entries stand above; these alone are read.
    """
    above = Window.partitionBy("list_id").orderBy(F.col("bucket").desc()).rowsBetween(Window.unboundedPreceding, -1)
    upper = sketch.join(F.broadcast(terms.select("list_id").distinct()), "list_id").withColumn("over", F.coalesce(F.sum("freq").over(above), F.lit(0))).where(F.col("over") < most)
    wanted = terms.join(upper.select("list_id", "bucket"), "list_id")
    return named(index, wanted, ["bucket"]).where((F.col("rnk") <= most) & (F.col("rnk") <= F.col("k"))).select("qid", "k", "list_id", "weight", "m", "total_weight", "item_id", "score_u", "bucket", "rnk")


def low_value(sketch: DataFrame, cfg: Config) -> DataFrame:
    """(list_id, low_u): what an item in no high bucket is given."""
    low = sketch.where("not is_high").groupBy("list_id").agg(F.sum("sum_u").alias("s"), F.sum("freq").alias("n"), F.max("ub_u").alias("ub"), F.min("lb_u").alias("lb"))
    value = {"weighted_avg": average(F.col("s"), F.col("n")), "zero": F.lit(0).cast("bigint"), "ub": F.col("ub"), "lb": F.col("lb")}[cfg.impute_low]
    return low.select("list_id", value.alias("low_u"))


def impute(sketch: DataFrame, filters: DataFrame, terms: DataFrame, known: DataFrame, cfg: Config) -> DataFrame:
    """(qid, list_id, item_id, score_u, is_low) for every item seen in round one and every list that has not sent it."""
    seen = known.select("qid", "item_id").distinct()
    # seen items of a query times its lists: at most k m^2 rows for a query
    missing = seen.join(F.broadcast(terms.select("qid", "list_id")), "qid").join(known.select("qid", "list_id", "item_id"), ["qid", "list_id", "item_id"], "left_anti")
    high = sketch.where("is_high").select("list_id", "bucket", "bits")
    value = {"avg": "avg_u", "ub": "ub_u", "lb": "lb_u"}[cfg.impute_hit]
    hits = probe(filters, missing.join(high, "list_id"), cfg).groupBy("qid", "list_id", "item_id").agg(F.max("bucket").alias("bucket"))
    valued = hits.join(sketch.select("list_id", "bucket", F.col(value).alias("hit_u")), ["list_id", "bucket"]).select("qid", "list_id", "item_id", "hit_u")
    full = missing.join(valued, ["qid", "list_id", "item_id"], "left").join(low_value(sketch, cfg), "list_id", "left")
    score = F.coalesce("hit_u", "low_u", F.lit(0).cast("bigint"))
    if cfg.cap_imputed:
        last = known.groupBy("qid", "list_id").agg(F.min("score_u").alias("last_u"))
        floor = sketch.where("is_high").groupBy("list_id").agg(F.min("lb_u").alias("floor_u"))
        full = full.join(last, ["qid", "list_id"], "left").join(floor, "list_id", "left")
        score = F.least(score, F.coalesce("last_u", score), F.when(F.col("hit_u").isNull(), F.col("floor_u")).otherwise(score))
    return full.select("qid", "list_id", "item_id", score.alias("score_u"), F.col("hit_u").isNull().alias("is_low"))


def estimates(terms: DataFrame, known: DataFrame, imputed: DataFrame, cfg: Config, most: int) -> DataFrame:
    """(qid, rank, item_id, total_u): the estimated top k."""
    both = known.select("qid", "list_id", "item_id", "score_u").union(imputed.select("qid", "list_id", "item_id", "score_u"))
    totals = both.join(F.broadcast(terms), ["qid", "list_id"]).groupBy("qid", "k", "item_id").agg(combined(cfg).alias("total_u"))
    return rank_totals(totals, most)


def threshold(terms: DataFrame, estimate: DataFrame) -> DataFrame:
    """(qid, k, m, total_weight, t_hat): the estimated k-th total; 0 where fewer than k items were seen."""
    kth = estimate.join(F.broadcast(terms.select("qid", "k").distinct()), "qid").where("rank = k").select("qid", F.col("total_u").alias("t"))
    return terms.select("qid", "k", "m", "total_weight").distinct().join(kth, "qid", "left").withColumn("t_hat", F.coalesce("t", F.lit(0).cast("bigint"))).drop("t")


def quality(imputed: DataFrame, estimate: DataFrame) -> DataFrame:
    """(qid, low_share): the share of low-end imputations among the scores imputed for the estimated top k."""
    top = imputed.join(estimate.select("qid", "item_id"), ["qid", "item_id"])
    return top.groupBy("qid").agg(F.avg(F.col("is_low").cast("int")).alias("low_share"))
