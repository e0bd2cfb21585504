"""The sketch methods: two rounds, three rounds, or the better of both for each query of a batch."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators import explore, reduce
from ..operators.cut import above, cuts, scan
from ..operators.retrieve import final
from ..operators.sketch import build_filters, build_sketch, rebucket
from ..sources.indexes import ListIndex
from ..sources.store import stored
from .config import Config
from .optimizer import cell_bits, decisions

TRACE = ["method", "qid", "round", "list_id", "direction", "msg_kind", "n_units", "bytes", "sorted_acc", "random_acc"]


@dataclass
class TopKIndex:
    """Postings with their sketches: what all queries of a collection share."""

    lists: ListIndex
    sketch: DataFrame
    filters: DataFrame
    cfg: Config


@dataclass
class TopKRun:
    """``result`` (qid, rank, item_id, total_u, total), ``trace`` of messages, and the frames in between by name.

    The trace is planned when it is first asked for: an answer alone does not pay for its accounting.
    """

    method: str
    result: DataFrame
    accounting: Callable[[], DataFrame]
    frames: dict[str, DataFrame] = field(default_factory=dict)
    #: A run of the method without its last round, where that is a method of its own and shares the rounds before.
    without_last: TopKRun | None = None

    @cached_property
    def trace(self) -> DataFrame:
        return self.accounting()

    def explain(self, mode: str = "formatted") -> None:
        self.result.explain(mode)


def prepare(lists: ListIndex, cfg: Config = Config()) -> TopKIndex:
    """Sketches and filters of all lists, made once; postings are put into the buckets of the configured histogram form."""
    if cfg.hist_form != "equiwidth":
        lists = ListIndex(rebucket(lists, cfg.hist_form), lists.n_buckets, lists.slots)
    sketch = build_sketch(lists, cfg)
    return TopKIndex(lists, sketch, build_filters(lists, sketch, cfg), cfg)


def max_k(queries: DataFrame) -> int:
    """The largest k of a batch, for the pushed-down rank filter."""
    return int(queries.agg(F.max("k")).first()[0] or 0)


def messages(rows: DataFrame, method: str, round_: int, direction: str, kind: str, units: Column, size: Column, sorted_acc: Column | int = 0, random_acc: Column | int = 0) -> DataFrame:
    """Trace rows from (qid, list_id, ...)."""
    col = lambda x: x if isinstance(x, Column) else F.lit(x)
    return rows.select(
        F.lit(method).alias("method"), "qid", F.lit(round_).alias("round"), "list_id", F.lit(direction).alias("direction"), F.lit(kind).alias("msg_kind"),
        units.cast("bigint").alias("n_units"), size.cast("double").alias("bytes"), col(sorted_acc).cast("bigint").alias("sorted_acc"), col(random_acc).cast("bigint").alias("random_acc"),
    )


def union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def counted(rows: DataFrame, limits: DataFrame) -> DataFrame:
    """(qid, list_id, n) with zeros for lists that send nothing."""
    n = rows.groupBy("qid", "list_id").agg(F.count(F.lit(1)).alias("n"))
    return limits.select("qid", "list_id").join(n, ["qid", "list_id"], "left").fillna(0, ["n"])


@dataclass
class Explored:
    terms: DataFrame
    known: DataFrame
    imputed: DataFrame
    estimate: DataFrame
    limits: DataFrame
    most: int


def first_round(index: TopKIndex, queries: DataFrame, cfg: Config) -> Explored:
    most = max_k(queries)
    terms = explore.bind(queries, index.sketch)
    # what later steps read again is a few rows for each query; written, it also keeps later plans short
    terms = stored(terms)
    known = stored(explore.top_entries(index.lists, index.sketch, terms, most))
    imputed = stored(explore.impute(index.sketch, index.filters, terms, known, cfg))
    estimate = stored(explore.estimates(terms, known, imputed, cfg, most))
    limits = stored(cuts(terms, explore.threshold(terms, estimate), cfg, index.lists.n_buckets, index.sketch))
    return Explored(terms, known, imputed, estimate, limits, most)


def first_round_trace(index: TopKIndex, e: Explored, cfg: Config, method: str) -> list[DataFrame]:
    size = cfg.sizes
    start = messages(e.terms, method, 1, "down", "start", F.lit(1), F.lit(size.term + size.number))
    top = counted(e.known, e.terms)
    sketch = e.terms.select("qid", "list_id").join(index.sketch, "list_id")
    shape = sketch.groupBy("qid", "list_id").agg(F.sum(F.col("is_high").cast("int")).alias("high"), F.sum((~F.col("is_high")).cast("int")).alias("low"), F.coalesce(F.sum("bits"), F.lit(0)).alias("bits"))
    return [
        start,
        messages(top, method, 1, "up", "topk", F.col("n"), F.col("n") * size.pair, F.col("n")),
        messages(shape, method, 1, "up", "high_bucket", F.col("high"), F.col("high") * (4 * size.number) + F.ceil(F.col("bits") / 8)),
        messages(shape, method, 1, "up", "low_bucket", F.col("low"), F.col("low") * (2 * size.number)),
    ]


def two_rounds(index: TopKIndex, e: Explored, cfg: Config, method: str) -> TopKRun:
    found = scan(index.lists, e.limits).where(above())
    if not cfg.resend:
        found = found.where("rnk > k")
    result = final(e.terms, [e.known, found], cfg, e.most) if cfg.final_fill == "received" else final(e.terms, [e.known, found, _filled(e, found)], cfg, e.most)

    def trace() -> DataFrame:
        sent, deeper = counted(found, e.terms), counted(found.where("rnk > k"), e.terms)
        return union(
            [
                *first_round_trace(index, e, cfg, method),
                messages(e.terms, method, 2, "down", "cut", F.lit(1), F.lit(cfg.sizes.number)),
                messages(sent.join(deeper.withColumnRenamed("n", "deeper"), ["qid", "list_id"]), method, 2, "up", "pairs", F.col("n"), F.col("n") * cfg.sizes.pair, F.col("deeper")),
            ]
        )

    return TopKRun(method, result, trace, {"known": e.known, "imputed": e.imputed, "estimate": e.estimate, "limits": e.limits, "candidates": found})


def _filled(e: Explored, found: DataFrame) -> DataFrame:
    """Imputed scores of pairs that were not received."""
    return e.imputed.select("qid", "list_id", "item_id", "score_u").join(found.select("qid", "list_id", "item_id"), ["qid", "list_id", "item_id"], "left_anti")


def three_rounds(index: TopKIndex, e: Explored, cfg: Config, method: str) -> TopKRun:
    n = index.lists.n_buckets
    # one scan of the upper buckets; maps and what is sent both read its result
    found = stored(reduce.candidates(index.lists, e.limits, cfg))
    scores = reduce.true_scores(index.lists, e.limits, e.estimate)
    limits = e.limits
    if cfg.refine_estimate:  # the true scores replace imputed ones; sites keep the cut they were told
        better = explore.threshold(e.terms, explore.rank_totals(union([e.known.select("qid", "list_id", "item_id", "score_u"), scores]).distinct().join(F.broadcast(e.terms), ["qid", "list_id"]).groupBy("qid", "k", "item_id").agg(explore.combined(cfg).alias("total_u")), e.most))
        limits = cuts(e.terms, better, cfg, n, index.sketch)
    lengths = stored(reduce.map_lengths(e.limits, index.sketch, e.known, found, cfg))
    marks = reduce.maps(found, lengths, cfg)
    known = e.known
    if cfg.credit_known:
        known = union([e.known.select("qid", "list_id", "item_id", "score_u"), scores]).distinct()
    interesting = stored(reduce.columns(marks, limits, lengths, index.sketch, known, cfg))
    kept = reduce.refined(found, lengths, interesting, cfg)
    parts = [e.known, scores, kept] + ([_filled(e, kept)] if cfg.final_fill == "sketch" else [])
    result = final(e.terms, parts, cfg, e.most)

    def trace() -> DataFrame:
        size = cfg.sizes
        bits = cell_bits(n, cfg.map_kind)
        read = counted(found.where("rnk > k"), e.terms)
        looked = counted(scores, e.terms)
        per_list = e.terms.select("qid", "list_id", "k").join(F.broadcast(lengths), "qid")
        wide = F.ceil(F.col("b") * bits / 8)
        told = per_list.join(interesting.groupBy("qid").agg(F.count(F.lit(1)).alias("columns")), "qid", "left").fillna(0, ["columns"])
        return union(
            [
                *first_round_trace(index, e, cfg, method),
                messages(per_list, method, 2, "down", "estimate", F.col("k"), (F.col("k") + 2) * size.number),
                messages(per_list.join(read, ["qid", "list_id"]), method, 2, "up", "bitmap", F.col("b"), wide, F.col("n")),
                messages(looked, method, 2, "up", "true_scores", F.col("n"), F.col("n") * size.pair, 0, F.col("n")),
                messages(told, method, 3, "down", "columns", F.col("columns"), F.least(F.ceil(F.col("b") / 8), F.col("columns") * size.column)),
                messages(counted(kept, e.terms), method, 3, "up", "pairs", F.col("n"), F.col("n") * size.pair),
            ]
        )

    frames = {"known": e.known, "imputed": e.imputed, "estimate": e.estimate, "limits": e.limits, "candidates": found, "lengths": lengths, "marks": marks, "columns": interesting, "refined": kept, "true_scores": scores}
    return TopKRun(method, result, trace, frames)


def sketch2(index: TopKIndex, queries: DataFrame, cfg: Config | None = None) -> TopKRun:
    """Estimate, cut, retrieve."""
    cfg = cfg or index.cfg
    return two_rounds(index, first_round(index, queries, cfg), cfg, "sketch2")


def sketch3(index: TopKIndex, queries: DataFrame, cfg: Config | None = None) -> TopKRun:
    """Estimate, cut, exchange candidate maps, retrieve what co-occurs."""
    cfg = cfg or index.cfg
    return three_rounds(index, first_round(index, queries, cfg), cfg, "sketch3")


def choose_rounds(index: TopKIndex, e: Explored, cfg: Config, mode: str = "paper") -> DataFrame:
    """(qid, m, d, b, r, ..., extra_round): mean candidate count, map length, and the marks that make a column interesting.

    The bound rule has no fixed count of marks; its stand-in is t_hat over the candidates' mean upper edge.
    """
    limits = F.broadcast(e.limits.select("qid", "list_id", "cut_bucket"))
    above_ = index.sketch.join(limits, "list_id").where("bucket >= cut_bucket")
    per_list = above_.groupBy("qid", "list_id").agg(F.sum("freq").alias("n"), F.sum(F.col("freq") * F.col("ub_u")).alias("s"))
    per_query = per_list.groupBy("qid").agg(F.sum("n").alias("n"), F.max("n").alias("most"), F.sum("s").alias("s"))
    head = e.limits.select("qid", "m", "t_hat").distinct()
    full = head.join(per_query, "qid", "left").fillna(0, ["n", "most", "s"])
    r = F.when(F.col("n") > 0, F.ceil(F.col("t_hat") * F.col("n") / F.greatest(F.lit(1), F.col("s")))).otherwise(1)
    fixed = {"count": F.lit(cfg.count), "majority": F.floor(F.col("m") / 2) + 1}.get(cfg.column_rule, r)
    shaped = full.select("qid", "m", (F.col("n") / F.col("m")).alias("d"), F.ceil(F.col("most") * F.lit(cfg.lf)).alias("b"), F.greatest(F.lit(1), F.least(F.col("m"), fixed)).cast("int").alias("r"))
    return decisions(shaped, cfg, mode)


def sketch_auto(index: TopKIndex, queries: DataFrame, cfg: Config | None = None, mode: str = "paper") -> TopKRun:
    """Each query of the batch takes the extra round where it is expected to pay; both ways run on disjoint queries."""
    cfg = cfg or index.cfg
    e = first_round(index, queries, cfg)
    choice = stored(choose_rounds(index, e, cfg, mode))

    def part(flag: bool) -> Explored:
        mine = F.broadcast(choice.where(F.col("extra_round") == flag).select("qid"))
        pick = lambda df: df.join(mine, "qid", "left_semi")
        return Explored(pick(e.terms), pick(e.known), pick(e.imputed), pick(e.estimate), pick(e.limits), e.most)

    with_, without = three_rounds(index, part(True), cfg, "sketch_auto"), two_rounds(index, part(False), cfg, "sketch_auto")
    return TopKRun("sketch_auto", with_.result.unionByName(without.result), lambda: with_.trace.unionByName(without.trace), {"choice": choice})
