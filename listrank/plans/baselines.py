"""What the sketch methods are compared with: exact and approximate baselines, each as a few set operations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import explore
from ..operators.cut import above, by_item, cuts, named, scan
from ..operators.explore import bind, combined, rank_totals
from ..operators.retrieve import final
from ..functions.hashing import family_hash
from ..sources.store import stored
from .config import UNITS, Config
from .methods import TopKIndex, TopKRun, counted, max_k, messages, union


def ship_all(index: TopKIndex, queries: DataFrame, cfg: Config | None = None) -> TopKRun:
    """All lists go to the coordinator: one round, the exact answer."""
    cfg = cfg or index.cfg
    terms = bind(queries, index.sketch)
    rows = named(index.lists, terms)
    size = cfg.sizes

    def trace() -> DataFrame:
        return union(
            [
                messages(terms, "ship_all", 1, "down", "start", F.lit(1), F.lit(size.term + size.number)),
                messages(counted(rows, terms), "ship_all", 1, "up", "pairs", F.col("n"), F.col("n") * size.pair, F.col("n")),
            ]
        )

    totals = by_item(index.lists, terms).groupBy("qid", "k", "item_id").agg(combined(cfg).alias("total_u"))
    return TopKRun("ship_all", rank_totals(totals, max_k(queries)).withColumn("total", F.col("total_u") / UNITS), trace, {"terms": terms})


def uniform3(index: TopKIndex, queries: DataFrame, cfg: Config | None = None, last: bool = True, compress: bool = False) -> TopKRun:
    """A uniform cut from partial sums, pruning by upper bounds, then look-ups of what is missing; without the last step ``uniform2``.

    ``compress``: round two sends scores by hash position, collisions upwards, and the last step fetches the
    survivors' positions in full.
    """
    cfg = cfg or index.cfg
    if cfg.agg != "sum":
        raise ValueError("the uniform cut is defined for sums")
    method = ("uniform3_hash" if compress else "uniform3") if last else "uniform2"
    n, size = index.lists.n_buckets, cfg.sizes
    most = max_k(queries)
    terms = stored(bind(queries, index.sketch))
    known = stored(explore.top_entries(index.lists, index.sketch, terms, most))
    partial = rank_totals(partial_of(known), most)
    limits = stored(cuts(terms, explore.threshold(terms, partial), cfg, n, index.sketch))
    # from the cut's bucket; at a bucket's edge an equal score lies one bucket lower
    wide = limits.withColumn("cut_bucket", F.greatest(F.lit(0), F.col("cut_bucket") - 1))
    found = scan(index.lists, wide).where(above(strict=False))
    pairs = stored(known.select("qid", "list_id", "item_id", "score_u").union(found.select("qid", "list_id", "item_id", "score_u")).distinct())
    keyed, key = pairs, "item_id"
    if compress:
        length = pairs.groupBy("qid", "list_id").agg(F.count(F.lit(1)).alias("c")).groupBy("qid").agg(F.ceil(F.max("c") * F.lit(cfg.lf)).alias("b"))
        placed = pairs.join(F.broadcast(length), "qid").withColumn("pos", family_hash(F.col("item_id"), 9, F.col("b")))
        keyed, key = placed.groupBy("qid", "list_id", "pos").agg(F.max("score_u").alias("score_u")), "pos"
    sums = keyed.join(F.broadcast(terms.select("qid", "list_id", "k", "m")), ["qid", "list_id"]).groupBy("qid", "k", "m", key).agg(F.sum("score_u").alias("total_u"), F.count(F.lit(1)).alias("there"))
    item_sums = sums if not compress else pairs.join(F.broadcast(terms.select("qid", "list_id", "k", "m")), ["qid", "list_id"]).groupBy("qid", "k", "m", "item_id").agg(F.sum("score_u").alias("total_u"), F.count(F.lit(1)).alias("there"))
    second = explore.threshold(terms, rank_totals(item_sums if not compress else partial_of(known), most))
    bounded = sums.join(F.broadcast(second.select("qid", F.col("t_hat").alias("t2"))), "qid").join(F.broadcast(limits.select("qid", F.col("t_hat").alias("t1")).distinct()), "qid")
    survivors = bounded.where((F.col("total_u") - F.col("t2")) * F.col("m") + (F.col("m") - F.col("there")) * F.col("t1") >= 0)
    names = pairs.select("qid", "item_id").distinct()
    items = survivors.select("qid", "item_id") if not compress else placed.select("qid", "item_id", "pos").distinct().join(survivors.select("qid", "pos"), ["qid", "pos"], "left_semi").select("qid", "item_id")
    asked = items.join(F.broadcast(terms.select("qid", "list_id")), "qid").join(pairs, ["qid", "list_id", "item_id"], "left_anti")
    # what the cut has not sent stands at or below the cut's bucket: look-ups read those buckets of the lists only
    lower = limits.withColumn("bucket", F.explode(F.sequence(F.lit(0), F.col("cut_bucket")))).select("list_id", "bucket").distinct()
    fetched = named(index.lists, lower, ["bucket"]).select("list_id", "item_id", "score_u").join(asked, ["list_id", "item_id"]).select("qid", "list_id", "item_id", "score_u")

    def accounting(method: str, last: bool) -> DataFrame:
        deeper = counted(found.where("rnk > k"), terms)
        up = counted(found, terms).join(deeper.withColumnRenamed("n", "deeper"), ["qid", "list_id"])
        wide_bytes = F.col("n") * size.pair
        trace = [
            messages(terms, method, 1, "down", "start", F.lit(1), F.lit(size.term + size.number)),
            messages(counted(known, terms), method, 1, "up", "topk", F.col("n"), F.col("n") * size.pair, F.col("n")),
            messages(terms, method, 2, "down", "cut", F.lit(1), F.lit(size.number)),
        ]
        if compress:
            trace.append(messages(up.join(F.broadcast(length), "qid"), method, 2, "up", "pairs", F.col("n"), F.least(wide_bytes, F.col("b") * F.lit(2)), F.col("deeper")))
        else:
            trace.append(messages(up, method, 2, "up", "pairs", F.col("n"), wide_bytes, F.col("deeper")))
        if last:
            looked = counted(asked, terms)
            trace.append(messages(looked, method, 3, "down", "probe", F.col("n"), F.col("n") * size.number))
            trace.append(messages(looked, method, 3, "up", "true_scores", F.col("n"), F.col("n") * size.number, 0, F.col("n")))
        return union(trace)

    def run(method: str, last: bool) -> TopKRun:
        result = final(terms, [pairs, fetched] if last else [pairs], cfg, most)
        return TopKRun(method, result, lambda: accounting(method, last), {"known": known, "limits": limits, "pairs": pairs, "survivors": survivors, "names": names})

    made = run(method, last)
    if last and not compress:
        made.without_last = run("uniform2", False)  # the same first two rounds
    return made


def partial_of(known: DataFrame) -> DataFrame:
    return known.groupBy("qid", "k", "item_id").agg(F.sum("score_u").alias("total_u"))


def floors(index: TopKIndex, terms: DataFrame, most: int) -> DataFrame:
    """(qid, k, m, total_weight, t_hat): the k-th sum of each query's top entries, which the k-th total is not below; 0 where they show fewer than k items."""
    known = explore.top_entries(index.lists, index.sketch, terms, most)
    return stored(explore.threshold(terms, rank_totals(partial_of(known), most)))


def uniform2(index: TopKIndex, queries: DataFrame, cfg: Config | None = None) -> TopKRun:
    """The first two rounds of ``uniform3``: approximate."""
    return uniform3(index, queries, cfg, last=False)


def stop_rounds(index: TopKIndex, terms: DataFrame, batch: str, most: int, cfg: Config) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(items, stops, rows): totals and first rounds of the items that can matter, per query the round at which the threshold test succeeds, and the entries that can matter to it.

    The threshold of round r sums the scores at depth r * batch (0 past a list's end). The k-th best total
    seen by then reaches it as soon as k items have total >= threshold; thresholds only fall, so each item
    counts from one round on, and the stop is the k-th smallest such round: no loop over rounds.

    Two bounds keep this off windows over all items. An item whose total is below the k-th counts no earlier
    than those above it, so only totals from the k-th on are ordered. And one entry past the last whose
    score times m exceeds the k-th total the threshold is at most that total, so no list is read deeper than
    that, in whole rounds, and one round more. A lower bound of the k-th total gives a depth that is no
    smaller: an item that neither reaches the bound nor stands above that depth is added up, but not kept.
    """
    floor = floors(index, terms, most)

    def reached(limit: DataFrame) -> DataFrame:
        upper = scan(index.lists, cuts(terms, limit, cfg, index.lists.n_buckets, index.sketch)).where(above())
        deep = limit.select("qid", "k").join(upper.groupBy("qid").agg(F.max("rnk").alias("deep")), "qid", "left").fillna(0, ["deep"])
        return stored(deep.select("qid", ((F.ceil((F.col("deep") + 1) / F.expr(batch)) + 1) * F.expr(batch)).cast("int").alias("last_rnk")))

    kept = floor.select("qid", F.col("t_hat").alias("floor")).join(reached(floor), "qid")
    at = F.ceil(F.col("rnk") / F.expr(batch)).cast("int")
    items = by_item(index.lists, terms).withColumn("r", at).groupBy("qid", "k", "item_id").agg(F.sum("score_u").alias("total_u"), F.min("r").alias("r0"), F.count(F.lit(1)).alias("there"))
    items = stored(items.join(F.broadcast(kept), "qid").where((F.col("total_u") >= F.col("floor")) | (F.col("r0") * F.expr(batch) <= F.col("last_rnk"))).drop("floor", "last_rnk"))
    limit = stored(explore.threshold(terms, rank_totals(items, most)))
    kth = limit.select("qid", F.col("t_hat").alias("kth"))
    wanted = terms.join(reached(limit), "qid")
    lengths = named(index.lists, terms.select("list_id").distinct()).groupBy("list_id").agg(F.max("rnk").alias("n"))
    ends = terms.join(lengths, "list_id").select("qid", "list_id", (F.floor((F.col("n") - 1) / F.expr(batch)) + 1).cast("int").alias("r"), F.lit(0).cast("bigint").alias("score_u"))
    # each list once, down to its deepest query, before it is read for every query
    deepest = named(index.lists, wanted.groupBy("list_id").agg(F.max("last_rnk").alias("most_rnk"))).where("rnk <= most_rnk").select("list_id", "item_id", "score_u", "rnk")
    read = deepest.join(F.broadcast(wanted), "list_id").where("rnk <= last_rnk").select("qid", "k", "list_id", "item_id", "score_u", "rnk", "m")
    # a list's contribution to the threshold changes at the rounds its entries close
    closing = read.withColumn("r", F.when(F.col("rnk") % F.expr(batch) == 0, (F.col("rnk") / F.expr(batch)).cast("int"))).where("r is not null").select("qid", "list_id", "r", "score_u")
    # at a list's end the test sees nothing more below it
    each = closing.union(ends).groupBy("qid", "list_id", "r").agg(F.min("score_u").alias("score_u"))
    before = Window.partitionBy("qid", "list_id").orderBy("r")
    change = each.withColumn("delta", F.col("score_u") - F.lag("score_u").over(before))
    firsts = change.where("delta is null").select("qid", "r", "score_u", F.lit(1).alias("opened"))
    later = change.where("delta is not null").select("qid", "r", F.col("delta").alias("score_u"), F.lit(0).alias("opened"))
    steps = firsts.union(later).groupBy("qid", "r").agg(F.sum("score_u").alias("d"), F.sum("opened").alias("o"))
    running = Window.partitionBy("qid").orderBy("r")
    thresholds = steps.select("qid", "r", F.sum("d").over(running).alias("t"), F.sum("o").over(running).alias("o")).join(F.broadcast(terms.select("qid", "m").distinct()), "qid").where("o = m").select("qid", "r", "t")
    rivals = items.join(F.broadcast(kth), "qid").where(F.col("total_u") >= F.col("kth"))
    merged = rivals.select("qid", F.col("total_u").alias("v"), F.lit(None).cast("int").alias("r"), "item_id", "r0", "k").union(thresholds.select("qid", F.col("t").alias("v"), "r", F.lit(None).cast("bigint"), F.lit(None).cast("int"), F.lit(None).cast("int")))
    upto = Window.partitionBy("qid").orderBy("v").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    counts_from = merged.withColumn("from", F.min("r").over(upto)).where("item_id is not null").withColumn("e", F.greatest("from", "r0"))
    nth = Window.partitionBy("qid").orderBy("e")
    stop = counts_from.where("e is not null").withColumn("nth", F.row_number().over(nth)).where("nth = k").select("qid", F.col("e").alias("stop"))
    whole = ends.groupBy("qid").agg(F.max("r").alias("last"))
    return items, whole.join(stop, "qid", "left").select("qid", F.least(F.coalesce("stop", "last"), "last").alias("stop")), read


def batched_ta(index: TopKIndex, queries: DataFrame, cfg: Config | None = None, batch: str = "k", method: str = "batched_ta", probe: str = "random") -> TopKRun:
    """The threshold algorithm fed by batches of entries; a new item is looked up in every list that has not shown it. Exact.

    ``batch`` is an expression over k ('k', '1', '100'). ``probe`` 'none' looks nothing up: it stops when all
    that has not been collected can be pruned, and reports the totals collected by then (the same items).
    """
    cfg = cfg or index.cfg
    if probe == "none":
        return nra_search(index, queries, cfg, 0.0, f"{method}_no_probe", batch)
    if cfg.agg != "sum":
        raise ValueError("the stop test is written for sums")
    terms = bind(queries, index.sketch)
    most = max_k(queries)
    items, stops, reach = stop_rounds(index, terms, batch, most, cfg)
    stops = stored(stops)
    seen = items.join(F.broadcast(stops), "qid").where("r0 <= stop")
    result = rank_totals(seen.select("qid", "k", "item_id", "total_u"), most).withColumn("total", F.col("total_u") / UNITS)

    def trace() -> DataFrame:
        read = reach.join(F.broadcast(stops), "qid").where(F.col("rnk") <= F.expr(batch) * F.col("stop"))
        depth = read.withColumn("r", F.ceil(F.col("rnk") / F.expr(batch)).cast("int"))
        size = cfg.sizes
        by_round = depth.groupBy("qid", "list_id", "r").agg(F.count(F.lit(1)).alias("n"))
        # a look-up goes to each list that first shows the item after its first round, or never
        shown = depth.groupBy("qid", "item_id", "list_id").agg(F.min("r").alias("r"))
        wanted = seen.select("qid", "item_id", "r0").join(F.broadcast(terms.select("qid", "list_id")), "qid").join(shown, ["qid", "item_id", "list_id"], "left").where("r is null or r > r0")
        looked = wanted.groupBy("qid", "list_id", F.col("r0").alias("r")).agg(F.count(F.lit(1)).alias("n"))
        make = lambda df, kind, s, r, per: df.select(F.lit(method).alias("method"), "qid", F.col("r").alias("round"), "list_id", F.lit("up").alias("direction"), F.lit(kind).alias("msg_kind"), F.col("n").alias("n_units"), (F.col("n") * per).cast("double").alias("bytes"), (F.col("n") * s).cast("bigint").alias("sorted_acc"), (F.col("n") * r).cast("bigint").alias("random_acc"))
        return union([messages(terms, method, 1, "down", "start", F.lit(1), F.lit(size.term + size.number)), make(by_round, "batch", 1, 0, size.pair), make(looked, "probe", 0, 1, 2 * size.number)])

    return TopKRun(method, result, trace, {"stops": stops})


def remote_ta(index: TopKIndex, queries: DataFrame, cfg: Config | None = None) -> TopKRun:
    """One entry in each message."""
    return batched_ta(index, queries, cfg, "1", "remote_ta")


def ta_local(index: TopKIndex, queries: DataFrame, cfg: Config | None = None) -> TopKRun:
    """The threshold algorithm at one place: entry by entry, with random access; no messages count."""
    run = batched_ta(index, queries, cfg, "1", "ta_local")
    return TopKRun("ta_local", run.result, lambda: run.trace.withColumn("bytes", F.lit(0.0)), run.frames)


def unread(seen: DataFrame, last: DataFrame, sketch: DataFrame) -> DataFrame:
    """(qid, item_id, mean, var) of an item's missing scores, from the buckets of its unread lists that reach below the last score read."""
    mid = (F.col("lb_u") + F.col("ub_u")) / 2
    below = sketch.join(F.broadcast(last.select("qid", "list_id", "s")), "list_id").where("lb_u < s").groupBy("qid", "list_id").agg((F.sum("sum_u") / F.sum("freq")).alias("mean"), F.greatest(F.lit(1.0), F.sum(F.col("freq") * mid * mid) / F.sum("freq") - F.pow(F.sum("sum_u") / F.sum("freq"), 2)).alias("var"))
    whole = below.groupBy("qid").agg(F.sum("mean").alias("all_mean"), F.sum("var").alias("all_var"))
    read = seen.select("qid", "item_id", "list_id").join(F.broadcast(below), ["qid", "list_id"], "left").groupBy("qid", "item_id").agg(F.sum(F.coalesce("mean", F.lit(0.0))).alias("mean"), F.sum(F.coalesce("var", F.lit(0.0))).alias("var"))
    return read.join(F.broadcast(whole), "qid", "left").select("qid", "item_id", (F.coalesce("all_mean", F.lit(0.0)) - F.col("mean")).alias("mean"), F.greatest(F.lit(1.0), F.coalesce("all_var", F.lit(0.0)) - F.col("var")).alias("var"))


def nra_state(rows: DataFrame, terms: DataFrame, depths: DataFrame, most: int, delta: float = 0.0, sketch: DataFrame | None = None) -> DataFrame:
    """(qid, depth, done): whether the k best worst-case totals at a query's depth beat every other best case.

    With ``delta``, a seen item whose chance of passing the k-th is below it is no rival; what no list has shown still is.
    """
    at = rows.join(F.broadcast(depths), "qid")
    last = at.groupBy("qid", "list_id", "depth").agg(F.max("rnk").alias("n"), F.min(F.when(F.col("rnk") <= F.col("depth"), F.col("score_u"))).alias("s")).withColumn("s", F.when(F.col("depth") >= F.col("n"), 0).otherwise(F.col("s")))
    floor = last.groupBy("qid").agg(F.sum("s").alias("t"))
    seen = at.where("rnk <= depth").join(last.select("qid", "list_id", F.col("s").alias("own_last")), ["qid", "list_id"])
    sums = seen.groupBy("qid", "k", "item_id").agg(F.sum("score_u").alias("worst"), F.sum("own_last").alias("covered")).join(F.broadcast(floor), "qid").withColumn("best", F.col("worst") + F.col("t") - F.col("covered"))
    # the k best are few rows; every other item meets the k-th alone, and no window spans all items
    best = rank_totals(sums.select("qid", "k", "item_id", F.col("worst").alias("total_u")), most)
    kth = explore.threshold(terms, best).select("qid", F.col("t_hat").alias("kth"))
    others = sums.join(F.broadcast(best.select("qid", "item_id")), ["qid", "item_id"], "left_anti").join(F.broadcast(kth), "qid")
    if delta > 0:
        chance = 1 / (1 + F.exp(1.702 * (F.col("kth") - F.col("worst") - F.col("mean")) / F.sqrt("var")))
        others = others.join(unread(seen, last, sketch), ["qid", "item_id"]).where(F.coalesce(chance >= delta, F.lit(True)))
    rival = others.groupBy("qid").agg(F.max("best").alias("rival"))
    test = kth.where("kth > 0").join(floor, "qid").join(rival, "qid", "left")
    return depths.join(test, "qid", "left").select("qid", "depth", F.coalesce((F.col("kth") >= F.coalesce("rival", F.lit(0))) & (F.col("kth") >= F.col("t")), F.lit(False)).alias("done"))


def nra_local(index: TopKIndex, queries: DataFrame, cfg: Config | None = None) -> TopKRun:
    """Sorted access only: read until no other item can beat the k best lower bounds.

    The smallest sufficient depth is found by halving, all queries at once: as many jobs as a list's length
    has binary digits, each one aggregation. Reported totals are the lower bounds at that depth.
    """
    return nra_search(index, queries, cfg, 0.0, "nra_local")


def nra_search(index: TopKIndex, queries: DataFrame, cfg: Config | None, delta: float, method: str, batch: str = "1") -> TopKRun:
    """The depth search of ``nra_local``, ``nra_pruned`` and ``batched_ta`` without look-ups, which stops after whole batches."""
    cfg = cfg or index.cfg
    most = max_k(queries)
    terms = stored(bind(queries, index.sketch))
    rows = stored(named(index.lists, terms).select("qid", "k", "list_id", "item_id", "score_u", "rnk", "m"))  # probed by every halving
    spark = rows.sparkSession
    longest = {r["qid"]: (r["n"], r["b"]) for r in rows.groupBy("qid").agg(F.max("rnk").alias("n"), F.max(F.expr(batch)).cast("int").alias("b")).collect()}
    low, high = dict.fromkeys(longest, 0), {q: -(-n // b) for q, (n, b) in longest.items()}
    while any(high[q] - low[q] > 1 for q in high):
        middle = {q: (low[q] + high[q]) // 2 for q in high if high[q] - low[q] > 1}
        depths = spark.createDataFrame([(q, r * longest[q][1]) for q, r in middle.items()], "qid int, depth int")
        for r in nra_state(rows, terms, depths, most, delta, index.sketch).collect():
            (high if r["done"] else low)[r["qid"]] = middle[r["qid"]]
    depths = spark.createDataFrame([(q, min(r * longest[q][1], longest[q][0]), r) for q, r in high.items()], "qid int, depth int, rounds int")
    read = rows.join(F.broadcast(depths), "qid").where("rnk <= depth")
    totals = read.groupBy("qid", "k", "item_id").agg(F.sum("score_u").alias("total_u"))
    result = rank_totals(totals, most).withColumn("total", F.col("total_u") / UNITS)

    def local() -> DataFrame:
        return messages(counted(read, terms), method, 1, "up", "batch", F.col("n"), F.lit(0), F.col("n"))

    def remote() -> DataFrame:
        by_round = read.groupBy("qid", "list_id", F.ceil(F.col("rnk") / F.expr(batch)).cast("int").alias("round")).agg(F.count(F.lit(1)).alias("n"))
        sent = by_round.select(F.lit(method).alias("method"), "qid", "round", "list_id", F.lit("up").alias("direction"), F.lit("batch").alias("msg_kind"), F.col("n").alias("n_units"), (F.col("n") * cfg.sizes.pair).cast("double").alias("bytes"), F.col("n").alias("sorted_acc"), F.lit(0).cast("bigint").alias("random_acc"))
        return union([messages(terms, method, 1, "down", "start", F.lit(1), F.lit(cfg.sizes.term + cfg.sizes.number)), sent])

    return TopKRun(method, result, local if batch == "1" else remote, {"depths": depths})


def nra_pruned(index: TopKIndex, queries: DataFrame, delta: float = 0.05, cfg: Config | None = None) -> TopKRun:
    """``nra_local`` with probabilistic pruning: its stop test leaves out rivals whose chance of passing the k-th lower
    bound is below ``delta``. Sorted access only; approximate; ``delta`` 0 is ``nra_local``.

    A missing score is normal with the mean and variance of the list's entries below the depth, from the sketch.
    """
    return nra_search(index, queries, cfg, delta, "nra_pruned")
