"""Lists made from other lists or ids: Zipf scores, controlled overlap, expanded queries."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import family_hash
from ..operators.cut import named
from ..plans.config import UNITS
from .files import stored
from .indexes import ListIndex, bucket_of, finish, positions, units

#: Hash functions of the family used as draws.
DRAW, ORDER = 7, 8
#: Queries whose items are marked in one word.
MASKED = 60


def zipf_units(rank: Column, theta: float) -> Column:
    return units(F.pow(rank.cast("double"), F.lit(-float(theta))))


def placed_index(ranked: DataFrame, n_buckets: int) -> ListIndex:
    """An index of entries (list_id, item_id, score_u, rnk) whose ranks are known."""
    return ListIndex(ranked.select("list_id", "item_id", (F.col("score_u") / UNITS).alias("score"), "score_u", "rnk", bucket_of(F.col("score_u"), n_buckets).alias("bucket"), F.lit(0).alias("slot")), n_buckets)


def zipf_rescore(index: ListIndex, theta: float) -> ListIndex:
    """Ids and ranks as they are, scores rank ** -theta: the ranks stay, as the new scores only fall with them."""
    return placed_index(index.postings.select("list_id", "item_id", zipf_units(F.col("rnk"), theta).alias("score_u"), "rnk"), index.n_buckets)


def zipf_mass(n: float, theta: float) -> float:
    """Mass of the first n Zipf scores: the first thousand summed, the rest by the integral with its first corrections."""
    exact = min(int(n), 1_000)
    total = math.fsum(i**-theta for i in range(1, exact + 1))
    if n > exact:
        f = lambda x: math.log(x) if theta == 1 else x ** (1 - theta) / (1 - theta)
        slope = lambda x: -theta * x ** (-theta - 1)
        total += f(n) - f(exact) + (n**-theta - exact**-theta) / 2 + (slope(n) - slope(exact)) / 12
    return total


def mass_position(n: int, theta: float, share: float) -> int:
    """Smallest position whose prefix holds a share of the mass of n Zipf scores, by halving."""
    goal, low, high = share * zipf_mass(n, theta), 0, n
    while high - low > 1:
        middle = (low + high) // 2
        low, high = (low, middle) if zipf_mass(middle, theta) >= goal - 1e-9 else (middle, high)
    return high


def overlap_lists(ids: DataFrame, id_col: str, lists: int = 10, k: int = 20, omega: int = 600, theta: float = 0.7, n_buckets: int = 100) -> ListIndex:
    """List 1 in seeded order; in every other list each of its first k ids stands at a seeded draw from [k + 1, omega].

    Draws that fall together move down in the order of list 1; the other ids fill the free places in seeded
    order, list by list. At most k placed ids meet each filler, so the join is k rows wide.
    """
    draw = lambda i, size: family_hash(F.col("item_id") * 31 + F.col("l"), i, size)
    base = ids.select(F.col(id_col).cast("bigint").alias("item_id")).distinct()
    one = base.withColumn("l", F.lit(1).cast("bigint")).withColumn("h", draw(ORDER, 1 << 30))
    first = positions(one, "l", [F.col("h"), F.col("item_id")], "base").select("item_id", "base")
    others = first.withColumn("l", F.explode(F.sequence(F.lit(2).cast("bigint"), F.lit(lists).cast("bigint"))))
    placed = others.where(F.col("base") <= k).withColumn("v", F.lit(k + 1) + draw(DRAW, omega - k))
    by_draw = Window.partitionBy("l").orderBy("v", "base")  # k rows a list
    placed = placed.withColumn("i", F.row_number().over(by_draw)).withColumn("rnk", (F.col("i") + F.max(F.col("v") - F.col("i")).over(by_draw)).cast("int"))
    fillers = positions(others.where(F.col("base") > k).withColumn("h", draw(ORDER, 1 << 30)), "l", [F.col("h"), F.col("item_id")], "f")
    before = F.broadcast(placed.select("l", F.array((F.col("rnk") - F.col("i")).cast("int")).alias("gap")).groupBy("l").agg(F.flatten(F.collect_list("gap")).alias("gaps")))  # k numbers a list
    filled = fillers.join(before, "l").withColumn("rnk", (F.col("f") + F.size(F.filter("gaps", lambda g: g < F.col("f")))).cast("int"))
    every = first.select(F.lit(1).cast("bigint").alias("l"), "item_id", F.col("base").alias("rnk")).union(placed.select("l", "item_id", "rnk")).union(filled.select("l", "item_id", "rnk"))
    return placed_index(every.select(F.concat(F.lit("overlap:"), F.col("l").cast("string")).alias("list_id"), "item_id", zipf_units(F.col("rnk"), theta).alias("score_u"), "rnk"), n_buckets)


def common_items(index: ListIndex, entries: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, list_id, co): how many entries (list_id, item_id) of a list are items of each query's lists, where any is.

    Each item carries one bit for each of up to ``MASKED`` queries, so an entry is read and joined once and is
    never multiplied by the queries that hold its item: in common words' lists nearly all of them do.
    """
    qids = sorted(r["qid"] for r in queries.select("qid").distinct().collect())
    parts = []
    for at in range(0, len(qids), MASKED):
        own = qids[at : at + MASKED]
        places = F.create_map(*[F.lit(x) for i, q in enumerate(own) for x in (q, i)])
        asked = queries.where(F.col("qid").isin(own)).groupBy("list_id").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("bigint"), places[F.col("qid")])).alias("held"))
        masks = stored(named(index, asked).groupBy("item_id").agg(F.bit_or("held").alias("held")))
        counts = entries.join(masks, "item_id").groupBy("list_id").agg(*[F.sum(F.getbit("held", F.lit(i)).cast("bigint")).alias(f"co{i}") for i in range(len(own))])
        each = F.explode(F.array(*[F.struct(F.lit(q).alias("qid"), F.col(f"co{i}").alias("co")) for i, q in enumerate(own)])).alias("e")
        parts.append(counts.select("list_id", each).where("e.co > 0").select(F.col("e.qid").cast("int").alias("qid"), "list_id", F.col("e.co").alias("co")))
    if not parts:
        return queries.select("qid", "list_id", F.lit(0).cast("bigint").alias("co"))
    return stored(reduce(DataFrame.union, parts))


def expand_queries(index: ListIndex, queries: DataFrame, most: int = 18, least_df: int = 20) -> DataFrame:
    """``queries`` with the lists of highest lift among the items of each query's lists: a half to twice as many as it has, up to ``most`` in all."""
    queries = stored(queries)
    p = index.postings.select("list_id", "item_id")
    df = stored(p.groupBy("list_id").agg(F.count(F.lit(1)).alias("df")).where(F.col("df") >= least_df))
    common = p.join(df.select("list_id"), "list_id", "left_semi")
    met = common_items(index, common, queries)
    fresh = met.join(F.broadcast(queries.select("qid", "list_id")), ["qid", "list_id"], "left_anti").join(df, "list_id")
    lift = F.floor(F.col("co") * 1_000_000 / F.col("df"))
    order = Window.partitionBy("qid").orderBy(lift.desc(), F.col("df").desc(), "list_id")
    n = F.count(F.lit(1))
    head = queries.groupBy("qid").agg(F.max("k").alias("k"), F.least(F.lit(most) - n, F.floor(n * (1 + F.col("qid") % 4) / 2)).alias("extra"))
    # a literal bound first: every task keeps its best
    more = fresh.withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= most).join(F.broadcast(head), "qid").where(F.col("nth") <= F.col("extra"))
    return queries.unionByName(more.select("qid", "k", "list_id", F.lit(1).alias("weight")))


__all__ = ["expand_queries", "finish", "mass_position", "overlap_lists", "zipf_rescore"]
