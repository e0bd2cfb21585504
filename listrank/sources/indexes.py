"""Posting lists from tables: text, attribute values, measures, similarity.

A list entry is (list_id, item_id, score_u): the score in millionths, an integer from 1 to 1,000,000,
so that sums neither depend on their order nor on the engine. ``finish`` adds rank, bucket and slot: lists
are dealt over ``slots`` by a hash of their name, and stored folders are (slot, bucket).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.config import UNITS
from .files import stored

MIN_WORD = 1
#: Entries for which a stored index gets one more slot, and slots at most.
SLOT_ENTRIES, MOST_SLOTS = 5_000_000, 256


@dataclass
class ListIndex:
    """Postings (list_id, item_id, score, score_u, rnk, bucket, slot), and the counts of buckets and slots they were made with."""

    postings: DataFrame
    n_buckets: int
    slots: int = 1


def units(score: Column) -> Column:
    """A score in (0, 1] as an integer number of millionths, at least 1."""
    return F.greatest(F.lit(1), F.floor(score * UNITS + 0.5)).cast("bigint")


def bucket_of(score_u: Column, n: int) -> Column:
    """Equi-width bucket, closed on the right: the score 1 is in bucket n - 1."""
    return F.floor((score_u * n - 1) / F.lit(UNITS)).cast("int")


def slot_of(list_id: Column, slots: int) -> Column:
    return F.pmod(F.xxhash64(list_id), F.lit(slots)).cast("int")


def positions(rows: DataFrame, group: str, order: list[Column], name: str = "rnk") -> DataFrame:
    """``rows`` with the place of each in its group (from 1) under an order without ties.

    A sort by ranges over all tasks and not a window, which would need one task for a whole group: a row's
    place is its number within its task, less that of its group's first row there, plus the group's rows
    in the tasks before. What these offsets are made of is one row for each group and task it lies in.
    """
    laid = rows.repartitionByRange(F.col(group), *order).sortWithinPartitions(F.col(group), *order)
    laid = stored(laid.withColumn("_at", F.monotonically_increasing_id()))
    task = F.shiftright("_at", 33)
    spans = laid.groupBy(group, task.alias("_task")).agg(F.min("_at").alias("_from"), F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(group).orderBy("_task").rowsBetween(Window.unboundedPreceding, -1)
    spans = spans.select(group, "_task", "_from", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    placed = laid.withColumn("_task", task).join(spans, [group, "_task"])
    return placed.withColumn(name, (F.col("_at") - F.col("_from") + F.col("_before") + 1).cast("int")).select(*rows.columns, name)


def finish(entries: DataFrame, n_buckets: int = 100) -> ListIndex:
    """Rank (score descending, then item), bucket and slot of every entry."""
    if UNITS % n_buckets:
        raise ValueError("the bucket count must divide 1,000,000")
    plain = entries.select("list_id", F.col("item_id").cast("bigint").alias("item_id"), (F.col("score_u") / UNITS).alias("score"), "score_u")
    full = positions(plain, "list_id", [F.col("score_u").desc(), F.col("item_id")])
    return ListIndex(full.withColumn("bucket", bucket_of(F.col("score_u"), n_buckets)).withColumn("slot", F.lit(0)), n_buckets)


def rebucketed(index: ListIndex, n_buckets: int) -> ListIndex:
    """The same lists under another number of buckets."""
    return ListIndex(index.postings.withColumn("bucket", bucket_of(F.col("score_u"), n_buckets)), n_buckets, index.slots)


def words(docs: DataFrame, id_col: str, text_col: str, min_len: int = MIN_WORD) -> DataFrame:
    """(item_id, term, n): lower-case runs of letters of any script, of at least ``min_len``."""
    plain = F.regexp_replace(F.lower(F.col(text_col)), r"[^\p{L}]+", " ")
    each = docs.select(F.col(id_col).alias("item_id"), F.explode(F.split(plain, " ")).alias("term"))
    return each.where(F.length("term") >= min_len).groupBy("item_id", "term").agg(F.count(F.lit(1)).alias("n"))


def build_text_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_len: int = MIN_WORD, score: str = "tfidf", n_buckets: int = 100, prefix: str = "") -> ListIndex:
    """Lists of terms: share of the item's commonest term times idf over the largest idf, or a smoothed language model."""
    tf = words(docs, id_col, text_col, min_len)
    df = tf.groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.sum("n").alias("cf"))
    of_item = tf.groupBy("item_id").agg(F.max("n").alias("top"), F.sum("n").alias("size"))
    sums = df.agg(F.min("df").alias("least"), F.sum("cf").alias("all")).first()
    n_items, least, total = docs.count(), sums["least"] or 1, sums["all"] or 0
    joined = tf.join(df, "term").join(of_item, "item_id")
    if score == "tfidf":
        idf = F.log(F.lit(float(n_items)) / F.col("df")) / F.log(F.lit(float(n_items)) / F.lit(float(least)))
        raw = joined.withColumn("s", F.col("n") / F.col("top") * idf).where("s > 0")
    elif score == "lm":
        raw = joined.withColumn("r", F.log(1 + F.col("n") * F.lit(float(total)) / (F.col("size") * F.col("cf"))))
        most = raw.agg(F.max("r").alias("m")).first()["m"]
        raw = raw.withColumn("s", F.col("r") / F.lit(most))
    else:
        raise ValueError("score is 'tfidf' or 'lm'")
    return finish(raw.select(F.concat(F.lit(prefix), "term").alias("list_id"), "item_id", units(F.col("s")).alias("score_u")), n_buckets)


def build_attribute_index(items: DataFrame, id_col: str, values: Column, weight: Column, min_items: int = 5, n_buckets: int = 100, only: tuple[str, ...] = ()) -> ListIndex:
    """Lists of attribute values ('attr:value' strings in an array column); values of fewer than ``min_items`` items are left out, and all but those in ``only`` where it is given."""
    each = items.select(F.col(id_col).alias("item_id"), F.explode(F.array_distinct(values)).alias("list_id"), units(weight).alias("score_u"))
    if only:
        each = each.where(F.col("list_id").isin(*only))
    common = each.groupBy("list_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_items)
    return finish(each.join(common, "list_id", "left_semi"), n_buckets)


def build_measure_index(facts: DataFrame, item: Column, descriptor: Column, amount: Column, n_buckets: int = 100) -> ListIndex:
    """Lists of descriptors: an item's summed amount (integer units) over the list's largest."""
    sums = facts.select(descriptor.cast("string").alias("list_id"), item.alias("item_id"), amount.cast("bigint").alias("a")).where("a > 0")
    sums = sums.groupBy("list_id", "item_id").agg(F.sum("a").alias("a"))
    most = sums.groupBy("list_id").agg(F.max("a").alias("top"))
    score = F.greatest(F.lit(1).cast("bigint"), F.expr(f"cast((cast(a as decimal(38,0)) * {UNITS}) div top as bigint)"))
    return finish(sums.join(most, "list_id").select("list_id", "item_id", score.alias("score_u")), n_buckets)


def build_similarity_index(vectors: DataFrame, id_col: str, vector_col: str, anchor: list[float], n_buckets: int = 100) -> ListIndex:
    """One list for each dimension of ``anchor``: closeness to it, relative to the dimension's range."""
    dims = len(anchor)
    each = vectors.select(F.col(id_col).alias("item_id"), F.posexplode(F.slice(vector_col, 1, dims)).alias("d", "x")).withColumn("x", F.col("x").cast("double"))
    spread = each.groupBy("d").agg((F.max("x") - F.min("x")).alias("range"))
    target = F.array(*[F.lit(float(a)) for a in anchor])
    close = 1 - F.abs(F.col("x") - F.element_at(target, F.col("d") + 1)) / F.col("range")
    scored = each.join(F.broadcast(spread), "d").withColumn("s", close).where("s > 0")
    return finish(scored.select(F.concat(F.lit("dim:"), F.col("d").cast("string")).alias("list_id"), "item_id", units(F.least(F.lit(1.0), F.col("s"))).alias("score_u")), n_buckets)


def import_lists(spark: SparkSession, path: str, form: str = "parquet", n_buckets: int = 100) -> ListIndex:
    """Lists from files of (list_id, item_id, score) in any of Spark's forms (parquet, csv, json, orc); scores outside (0, 1] and null ids are left out."""
    raw = spark.read.schema("list_id string, item_id bigint, score double").format(form).load(path)
    good = raw.where("list_id is not null and item_id is not null and score > 0 and score <= 1")
    best = good.groupBy("list_id", "item_id").agg(F.max("score").alias("score"))
    return finish(best.select("list_id", "item_id", units(F.col("score")).alias("score_u")), n_buckets)
