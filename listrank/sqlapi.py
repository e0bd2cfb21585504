"""The methods from SQL: views of an index, and a top-k call that answers with a view."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .plans import baselines, methods
from .plans.config import Config
from .plans.methods import TopKIndex
from .workloads import batch

METHODS = {
    "sketch2": methods.sketch2,
    "sketch3": methods.sketch3,
    "sketch_auto": methods.sketch_auto,
    "ship_all": baselines.ship_all,
    "batched_ta": baselines.batched_ta,
    "remote_ta": baselines.remote_ta,
    "ta_local": baselines.ta_local,
    "nra_local": baselines.nra_local,
    "nra_pruned": baselines.nra_pruned,
    "uniform3": baselines.uniform3,
    "uniform2": baselines.uniform2,
}


def register(index: TopKIndex, prefix: str = "") -> None:
    """Views postings, sketch and sketch_words of an index."""
    index.lists.postings.createOrReplaceTempView(f"{prefix}postings")
    index.sketch.createOrReplaceTempView(f"{prefix}sketch")
    index.filters.createOrReplaceTempView(f"{prefix}sketch_words")


def topk(spark: SparkSession, index: TopKIndex, method: str, terms: list[str], k: int = 20, cfg: Config | None = None, view: str | None = None) -> DataFrame:
    """One query by any method; with ``view`` the answer can be used in SQL under that name."""
    run = METHODS[method](index, batch(spark, {1: tuple(terms)}, k), cfg=cfg)
    if view:
        run.result.createOrReplaceTempView(view)
    return run.result
