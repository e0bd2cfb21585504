"""The extra round: candidate maps, the grid of their columns, and the refined candidates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import family_hash
from ..plans.config import Config
from ..sources.indexes import ListIndex
from .cut import above, named, scan

#: Which hash function of the family places candidates (filters use the first ones).
PLACE = 9


def candidates(index: ListIndex, limits: DataFrame, cfg: Config) -> DataFrame:
    """Entries that enter the maps: unsent ones from the cut's bucket upwards, or all above the cut."""
    rows = scan(index, limits)
    return rows.where("rnk > k") if cfg.candidate_scope == "unsent" else rows.where(above())


def map_lengths(limits: DataFrame, sketch: DataFrame, known: DataFrame, found: DataFrame, cfg: Config) -> DataFrame:
    """(qid, size, b): the largest candidate count of a query's lists, and the map length that follows.

    For unsent candidates the coordinator knows the counts from the histograms and what it has received.
    """
    if cfg.candidate_scope == "unsent":
        there = sketch.select("list_id", F.col("bucket").alias("sb"), "freq").join(F.broadcast(limits.select("qid", "list_id", "cut_bucket")), "list_id").where("sb >= cut_bucket").groupBy("qid", "list_id").agg(F.sum("freq").alias("n"))
        sent = known.join(F.broadcast(limits.select("qid", "list_id", "cut_bucket")), ["qid", "list_id"]).where("bucket >= cut_bucket").groupBy("qid", "list_id").agg(F.count(F.lit(1)).alias("sent"))
        size = there.join(sent, ["qid", "list_id"], "left").select("qid", (F.col("n") - F.coalesce("sent", F.lit(0))).alias("n"))
    else:
        size = found.groupBy("qid", "list_id").agg(F.count(F.lit(1)).alias("n"))
    most = size.groupBy("qid").agg(F.max("n").alias("size"))
    full = limits.select("qid").distinct().join(most, "qid", "left").fillna(0, ["size"])
    return full.withColumn("b", F.greatest(F.lit(1).cast("bigint"), F.ceil(F.col("size") * F.lit(cfg.lf))))


def place(rows: DataFrame, lengths: DataFrame, cfg: Config) -> DataFrame:
    return rows.join(F.broadcast(lengths.select("qid", "b")), "qid").withColumn("pos", family_hash(F.col("item_id"), 0 if cfg.linear_hash else PLACE, F.col("b"), cfg.linear_hash))


def maps(found: DataFrame, lengths: DataFrame, cfg: Config) -> DataFrame:
    """(qid, list_id, pos, bucket): the marked positions only; of colliding items the highest bucket stays."""
    return place(found, lengths, cfg).groupBy("qid", "list_id", "pos").agg(F.max("bucket").alias("bucket"))


def mark_weights(sketch: DataFrame, known: DataFrame, terms: DataFrame, cfg: Config) -> DataFrame:
    """(qid, list_id, mark_u): one value for every mark of a list, from its histogram or its last sent entry."""
    mid = ((F.col("lb_u") + F.col("ub_u")) / 2).cast("double")
    stats = sketch.groupBy("list_id").agg(F.sum("sum_u").alias("s"), F.sum("freq").alias("n"), F.sum(F.col("freq") * mid * mid).alias("q"), F.sum(F.col("freq") * mid).alias("l"))
    mean = F.floor(F.col("s") / F.col("n")).cast("bigint")
    sd = F.sqrt(F.greatest(F.lit(0.0), F.col("q") / F.col("n") - F.pow(F.col("l") / F.col("n"), 2)))
    value = {"avg": mean, "sd": mean + F.floor(sd * cfg.mark_z).cast("bigint"), "max": F.col("last_u")}[cfg.weight_of_mark]
    last = known.groupBy("qid", "list_id").agg(F.min("score_u").alias("last_u"))
    return F.broadcast(terms.select("qid", "list_id")).join(stats, "list_id").join(last, ["qid", "list_id"], "left").select("qid", "list_id", value.alias("mark_u"))


def columns(marks: DataFrame, limits: DataFrame, lengths: DataFrame, sketch: DataFrame, known: DataFrame, cfg: Config) -> DataFrame:
    """(qid, pos): the interesting columns of the grid under the configured rule."""
    info = limits.select("qid", "list_id", "weight", "m", "t_hat", "divisor")
    if cfg.column_rule in ("count", "majority"):
        least = F.lit(cfg.count) if cfg.column_rule == "count" else F.floor(F.col("m") / 2) + 1
        return marks.groupBy("qid", "pos").agg(F.count(F.lit(1)).alias("n")).join(F.broadcast(limits.select("qid", "m").distinct()), "qid").where(F.col("n") >= least).select("qid", "pos")
    if cfg.column_rule == "weighted":
        bounds = marks.join(mark_weights(sketch, known, limits, cfg), ["qid", "list_id"]).select("qid", "list_id", "pos", F.col("mark_u").alias("bound"))
    else:
        bounds = marks.join(sketch.select("list_id", "bucket", F.col(f"{cfg.column_rule}_u").alias("bound")), ["list_id", "bucket"]).select("qid", "list_id", "pos", "bound")
    if cfg.credit_known:
        own = place(known.select("qid", "list_id", "item_id", "score_u"), lengths, cfg).select("qid", "list_id", "pos", F.col("score_u").alias("bound"))
        bounds = bounds.union(own).groupBy("qid", "list_id", "pos").agg(F.max("bound").alias("bound"))
    full = bounds.join(F.broadcast(info), ["qid", "list_id"])
    grid = full.groupBy("qid", "pos", "m", "t_hat", "divisor").agg(
        F.sum(F.col("bound") * (F.col("weight") if cfg.agg == "wsum" else F.lit(1))).alias("s"), F.count(F.lit(1)).alias("n"), F.max("bound").alias("hi"), F.min("bound").alias("lo")
    )
    if cfg.agg == "max":
        return grid.where("hi > t_hat").select("qid", "pos")
    if cfg.agg == "min":
        return grid.where("n = m and lo > t_hat").select("qid", "pos")
    hidden = (F.col("m") - F.col("n")) * F.floor(F.col("t_hat") / F.col("divisor")) if cfg.empty_bound == "cut" else F.lit(0)
    return grid.where(F.col("s") + hidden > F.col("t_hat")).select("qid", "pos")


def refined(found: DataFrame, lengths: DataFrame, interesting: DataFrame, cfg: Config) -> DataFrame:
    """Candidates whose position is an interesting column."""
    return place(found, lengths, cfg).join(interesting, ["qid", "pos"], "left_semi")


def true_scores(index: ListIndex, limits: DataFrame, estimate: DataFrame) -> DataFrame:
    """(qid, list_id, item_id, score_u) of the estimated top k in every list of its query: at most k m look-ups."""
    wanted = estimate.select("qid", "item_id").join(limits.select("qid", "list_id"), "qid")
    return named(index, wanted, ["item_id"]).select("qid", "list_id", "item_id", "score_u")
