"""Choosing settings: a grid of runs on a sample of a batch, and the cheapest that is good enough."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import family_hash
from ..operators import measures
from ..sources.store import stored
from . import baselines, methods
from .config import Config
from .methods import TopKIndex

#: The grid: shares of mass in filters, column rules of the extra round; the two-round form has no rule.
SHARES, RULES = (0.05, 0.10, 0.20), ("ub", "avg", "lb")
DRAWN = 5


def sampled(queries: DataFrame, share: float) -> DataFrame:
    """The same share of a batch on every run: queries whose hash lies below it."""
    return queries if share >= 1 else queries.where(family_hash(F.col("qid").cast("bigint"), DRAWN, 1_000) < int(share * 1_000))


def tune(index_of: Callable[[Config], TopKIndex], queries: DataFrame, cfg: Config = Config(), target_recall: float = 0.9, share: float = 1.0) -> DataFrame:
    """(high_share, method, column_rule, bytes, recall, chosen): the least bytes among settings that reach the target.

    ``index_of`` gives the index under a configuration. The grid is fixed and small; every run covers the
    whole sample of queries at once.
    """
    asked = stored(sampled(queries, share))
    truth = stored(baselines.ship_all(index_of(cfg), asked, cfg=cfg).result)
    costs, marks = [], []
    for high in SHARES:
        base = cfg.but(high_share=high)
        index = index_of(base)
        # neither the form nor the rule changes the first round: one serves all settings of a share
        explored = methods.first_round(index, asked, base)
        runs = {("sketch2", None): methods.two_rounds(index, explored, base, "sketch2")}
        runs |= {("sketch3", rule): methods.three_rounds(index, explored, base.but(column_rule=rule), "sketch3") for rule in RULES}
        for (name, rule), run in runs.items():
            tag = F.struct(F.lit(high).alias("high_share"), F.lit(name).alias("method"), F.coalesce(F.lit(rule).cast("string"), F.lit("")).alias("column_rule")).alias("setting")
            costs.append(stored(measures.bytes_total(run.trace).select(tag, "bytes")))
            marks.append(stored(measures.recall(run.result, truth).select(tag, "recall")))
    good = methods.union(marks).groupBy("setting").agg(F.avg("recall").alias("recall"))
    enough = F.col("recall") >= target_recall
    least = F.min(F.when(enough, F.col("bytes"))).over(Window.partitionBy())  # twelve rows
    chosen = F.coalesce(enough & (F.col("bytes") == least), F.lit(False)).alias("chosen")
    return methods.union(costs).join(good, "setting").select("setting.high_share", "setting.method", F.nullif("setting.column_rule", F.lit("")).alias("column_rule"), "bytes", "recall", chosen)
