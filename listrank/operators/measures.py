"""What a method costs and how good its answer is."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.config import Clock, Sizes


def net_ms(bytes_: Column, clock: Clock) -> Column:
    """One round trip for the first packet; what exceeds it at the given rate. Nothing sent costs nothing."""
    over = F.greatest(F.lit(0.0), bytes_ - F.lit(clock.packet))
    return F.when(bytes_ > 0, F.lit(clock.round_trip_ms) + over * F.lit(8 * 1000 / clock.bits_per_s)).otherwise(0.0)


def io_ms(random: Column, bytes_: Column, clock: Clock) -> Column:
    return random * F.lit(clock.seek_ms) + bytes_ * F.lit(1000 / clock.disk_bytes_per_s)


def bytes_total(trace: DataFrame) -> DataFrame:
    """(method, bytes): both directions, over the batch."""
    return trace.groupBy("method").agg(F.sum("bytes").alias("bytes"))


def bytes_by_terms(trace: DataFrame, terms: DataFrame) -> DataFrame:
    """(m, method, bytes): a batch's bytes by the number of lists that a query has."""
    return trace.join(F.broadcast(terms.select("qid", "m").distinct()), "qid").groupBy("m", "method").agg(F.sum("bytes").alias("bytes"))


def prediction(choice: DataFrame, found: DataFrame, kept: DataFrame) -> DataFrame:
    """(qid, direct_pairs, predicted_pairs, counted_pairs, saved): what the closed form expects of the extra round, and what came of it."""
    n = lambda rows, name: rows.groupBy("qid").agg(F.count(F.lit(1)).alias(name))
    rows = choice.join(n(found, "direct_pairs"), "qid", "left").join(n(kept, "counted_pairs"), "qid", "left").fillna(0, ["direct_pairs", "counted_pairs"])
    return rows.select("qid", "direct_pairs", (F.col("p_column") * F.col("d") * F.col("m")).alias("predicted_pairs"), "counted_pairs", (F.col("direct_pairs") - F.col("counted_pairs")).alias("saved"))


def at_sites(trace: DataFrame, site_map: DataFrame | None) -> DataFrame:
    """``trace`` with site_id: the site that answers for a list under ``site_map`` (list_id, site_id), or a site for each list."""
    if site_map is None:
        return trace.withColumn("site_id", F.col("list_id"))
    return trace.join(F.broadcast(site_map.select("list_id", F.col("site_id").cast("string").alias("site_id"))), "list_id")


def response_time(trace: DataFrame, clock: Clock = Clock(), sizes: Sizes = Sizes(), site_map: DataFrame | None = None) -> DataFrame:
    """(method, ms): in each round of a query the slowest site counts, with network, disk and processor, and the coordinator's own work on what it receives; rounds and queries add up."""
    seeks = F.sum("random_acc") + F.max(F.when(F.col("sorted_acc") > 0, 1).otherwise(0))
    work = (F.sum("sorted_acc") + F.sum("random_acc")) * clock.cpu_ms_per_entry
    up = F.sum(F.when(F.col("direction") == "up", F.col("n_units")).otherwise(0))
    site = at_sites(trace, site_map).groupBy("method", "qid", "round", "site_id").agg((net_ms(F.sum("bytes"), clock) + io_ms(seeks, F.sum("sorted_acc") * sizes.pair, clock) + work).alias("ms"), up.alias("got"))
    rounds = site.groupBy("method", "qid", "round").agg((F.max("ms") + F.sum("got") * clock.cpu_ms_per_entry).alias("ms"))
    return rounds.groupBy("method").agg(F.sum("ms").alias("ms"))


def accesses(trace: DataFrame, clock: Clock = Clock()) -> DataFrame:
    """(method, sorted_acc, random_acc, probe_acc, rounds, local_cost): local cost counts a random access as so many sorted ones.

    ``random_acc`` counts every single-item look-up. ``probe_acc`` leaves out those for true scores of the
    estimate in a sketch method's second round, as the published tables seem to.
    """
    told = F.when((F.col("msg_kind") == "true_scores") & (F.col("round") == 2), 0).otherwise(F.col("random_acc"))
    per_query = trace.groupBy("method", "qid").agg(F.sum("sorted_acc").alias("s"), F.sum("random_acc").alias("r"), F.sum(told).alias("p"), F.max("round").alias("rounds"))
    return per_query.groupBy("method").agg(F.sum("s").alias("sorted_acc"), F.sum("r").alias("random_acc"), F.sum("p").alias("probe_acc"), F.sum("rounds").alias("rounds"), (F.sum("s") + F.sum("r") * F.lit(clock.random_to_sorted)).alias("local_cost"))


def site_load(trace: DataFrame, site_map: DataFrame | None = None) -> DataFrame:
    """(method, site_id, bytes, sorted_acc, random_acc), with subtotals of each method (null site)."""
    return at_sites(trace, site_map).rollup("method", "site_id").agg(F.sum("bytes").alias("bytes"), F.sum("sorted_acc").alias("sorted_acc"), F.sum("random_acc").alias("random_acc")).where("method is not null")


def recall(result: DataFrame, truth: DataFrame) -> DataFrame:
    """(qid, recall): share of the true top k that was returned."""
    hit = truth.select("qid", "item_id").join(result.select("qid", "item_id", F.lit(1).alias("hit")), ["qid", "item_id"], "left")
    return hit.groupBy("qid").agg((F.count("hit") / F.count(F.lit(1))).alias("recall"))


def score_error(result: DataFrame, truth: DataFrame) -> DataFrame:
    """(qid, score_error): mean difference of the i-th totals over the true last total; a missing position counts in full."""
    both = truth.select("qid", "rank", F.col("total_u").alias("t")).join(result.select("qid", "rank", F.col("total_u").alias("r")), ["qid", "rank"], "left")
    return both.groupBy("qid").agg((F.sum(F.abs(F.col("t") - F.coalesce("r", F.lit(0)))) / F.count(F.lit(1)) / F.min("t")).alias("score_error"))


def footrule(result: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(qid, footrule_sum, footrule): displacement over the union of both lists; an absent item stands at k + 1."""
    both = truth.select("qid", "item_id", F.col("rank").alias("a")).join(result.select("qid", "item_id", F.col("rank").alias("b")), ["qid", "item_id"], "full")
    d = F.abs(F.coalesce("a", F.lit(k + 1)) - F.coalesce("b", F.lit(k + 1)))
    return both.groupBy("qid").agg(F.sum(d).alias("footrule_sum"), (F.sum(d) / F.lit(k)).alias("footrule"))


def scorecard(result: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(qid, recall, score_error, footrule) of one method."""
    return recall(result, truth).join(score_error(result, truth), "qid").join(footrule(result, truth, k).select("qid", "footrule"), "qid")
