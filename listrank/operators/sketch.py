"""Score sketches: a histogram of each list, with a Bloom filter for each high bucket."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bloom import WORD, bloom_bits_column
from ..functions.hashing import family_hash, family_value
from ..plans.config import UNITS, Config
from ..sources.indexes import ListIndex

#: Words of filters that are broadcast as arrays.
HELD_WORDS = 1 << 20


def average(total, count):
    """Mean in whole units, halves rounded up: integers keep estimates alike on every engine."""
    return F.floor((2 * total + count) / (2 * count)).cast("bigint")


def rebucket(index: ListIndex, form: str) -> DataFrame:
    """Postings under other histogram forms: 'equidepth' by rank, 'log' by halvings of the score."""
    n, p = index.n_buckets, index.postings
    if form == "equiwidth":
        return p
    if form == "equidepth":
        size = p.groupBy("list_id").agg(F.count(F.lit(1)).alias("size"))
        return p.join(size, "list_id").withColumn("bucket", (n - 1 - F.floor((F.col("rnk") - 1) * n / F.col("size"))).cast("int")).drop("size")
    if form == "log":
        halvings = F.log2(F.lit(float(UNITS)) / F.col("score_u"))
        return p.withColumn("bucket", F.greatest(F.lit(0), n - 1 - F.floor(halvings * n / 20)).cast("int"))
    raise ValueError("form is 'equiwidth', 'equidepth' or 'log'")


def histogram(index: ListIndex, form: str = "equiwidth") -> DataFrame:
    """(list_id, bucket, lb_u, ub_u, freq, sum_u, avg_u) of the non-empty buckets."""
    rows = rebucket(index, form).groupBy("list_id", "bucket").agg(F.count(F.lit(1)).alias("freq"), F.sum("score_u").alias("sum_u"), F.max("score_u").alias("top_u"))
    rows = rows.withColumn("avg_u", average(F.col("sum_u"), F.col("freq")))
    if form == "equiwidth":
        width = UNITS // index.n_buckets
        rows = rows.withColumn("lb_u", (F.col("bucket") * width).cast("bigint")).withColumn("ub_u", ((F.col("bucket") + 1) * width).cast("bigint"))
    else:
        below = Window.partitionBy("list_id").orderBy("bucket")
        rows = rows.withColumn("lb_u", F.coalesce(F.lag("top_u").over(below), F.lit(0).cast("bigint"))).withColumn("ub_u", F.col("top_u"))
    return rows.select("list_id", "bucket", "lb_u", "ub_u", "freq", "sum_u", "avg_u")


def choose_high(hist: DataFrame, policy: str = "mass", share: float = 0.10) -> DataFrame:
    """``hist`` with is_high: the top buckets until they hold a share of mass or of entries, or leave an error of at most ``share``.

    'error': mean absolute deviation of low buckets from their common average, over all entries, in score.
    """
    above = Window.partitionBy("list_id").orderBy(F.col("bucket").desc()).rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy("list_id")
    if policy in ("mass", "docs"):
        what = "sum_u" if policy == "mass" else "freq"
        return hist.withColumn("is_high", F.coalesce(F.sum(what).over(above), F.lit(0)) < F.lit(float(share)) * F.sum(what).over(whole))
    if policy != "error":
        raise ValueError("policy is 'mass', 'docs' or 'error'")
    from_top = Window.partitionBy("list_id").orderBy(F.col("bucket").desc()).rowsBetween(Window.unboundedPreceding, 0)
    cuts = hist.select("list_id", F.col("bucket").alias("lowest"), (F.sum("sum_u").over(whole) - F.sum("sum_u").over(from_top)).alias("low_sum"), (F.sum("freq").over(whole) - F.sum("freq").over(from_top)).alias("low_n"), F.sum("freq").over(whole).alias("n"))
    low = F.when(F.col("low_n") > 0, average(F.col("low_sum"), F.col("low_n"))).otherwise(0)
    # at most n x n rows for a list, whatever its length
    spread = cuts.join(hist.select("list_id", "bucket", "freq", "avg_u"), "list_id").where("bucket <= lowest").groupBy("list_id", "lowest", "n").agg(F.sum(F.when(F.col("bucket") < F.col("lowest"), F.col("freq") * F.abs(F.col("avg_u") - low)).otherwise(0)).alias("dev"))
    first = spread.where(F.col("dev") <= F.lit(float(share) * UNITS) * F.col("n")).groupBy("list_id").agg(F.max("lowest").alias("lowest"))
    return hist.join(first, "list_id", "left").withColumn("is_high", F.col("bucket") >= F.coalesce("lowest", F.lit(0))).drop("lowest")


def build_sketch(index: ListIndex, cfg: Config) -> DataFrame:
    """Histogram, high buckets and their filter sizes (bits; null for low buckets); the buckets of ``index`` are those of the configured form."""
    high = choose_high(histogram(index, cfg.hist_form), cfg.high_policy, cfg.high_share)
    return high.withColumn("bits", F.when(F.col("is_high"), bloom_bits_column(F.col("freq"), cfg.fpp_round1, cfg.h)))


def hashed(rows: DataFrame, cfg: Config, own: list[str]) -> DataFrame:
    """``own`` columns of ``rows`` (item_id, bits, ...) with ``at``, a row for each hash.

    Hashes are columns of their own before they are exploded: a projection computes what they share once and in
    code that is compiled, the same expressions within one array do neither.
    """
    places = [f"_at{i}" for i in range(cfg.h)]
    wide = rows.select(*own, *[family_hash(F.col("item_id"), i, F.col("bits"), cfg.linear_hash).alias(p) for i, p in enumerate(places)])
    return wide.select(*own, F.explode(F.array(*places)).alias("at"))


def build_filters(index: ListIndex, sketch: DataFrame, cfg: Config) -> DataFrame:
    """(list_id, bucket, word_ix, word): one Bloom filter for each high bucket, as packed words."""
    high = sketch.where("is_high").select("list_id", "bucket", "bits")
    marked = index.postings.select("list_id", "bucket", "item_id").join(high, ["list_id", "bucket"])
    spots = hashed(marked, cfg, ["list_id", "bucket"])
    word = F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod("at", F.lit(WORD)).cast("int"))
    return spots.groupBy("list_id", "bucket", F.floor(F.col("at") / WORD).alias("word_ix")).agg(F.bit_or(word).alias("word"))


def probe(filters: DataFrame, keys: DataFrame, cfg: Config) -> DataFrame:
    """Those rows of ``keys`` (list_id, bucket, item_id, bits, ...) whose item may be in the bucket; never a false no."""
    own = keys.columns
    asked = hashed(keys, cfg, own)
    asked = asked.withColumn("word_ix", F.floor(F.col("at") / WORD))
    hit = asked.join(filters, ["list_id", "bucket", "word_ix"]).where(F.getbit("word", F.pmod("at", F.lit(WORD)).cast("int")) == 1)
    return hit.groupBy(*own).agg(F.count(F.lit(1)).alias("set")).where(F.col("set") == cfg.h).drop("set")


def probe_all(filters: DataFrame, items: DataFrame, buckets: DataFrame, cfg: Config) -> DataFrame:
    """(list_id, bucket, item_id): ``probe`` of every item (item_id) against every one of a few high buckets (list_id, bucket, bits).

    Up to ``HELD_WORDS`` the filters are broadcast as one array of words for each bucket. An item is then hashed once
    and not for each bucket, tested where it is, and no row is made or shuffled for an item, bucket and hash.
    """
    last = F.floor((F.col("bits") - 1) / WORD)
    if (buckets.agg(F.sum(last + 1)).first()[0] or 0) > HELD_WORDS:
        return probe(filters, items.join(F.broadcast(buckets), F.lit(True)), cfg).select("list_id", "bucket", "item_id")
    places = buckets.withColumn("word_ix", F.explode(F.sequence(F.lit(0).cast("bigint"), last))).join(filters, ["list_id", "bucket", "word_ix"], "left")
    entry = F.struct("word_ix", F.coalesce("word", F.lit(0).cast("bigint")).alias("word"))
    arrays = places.groupBy("list_id", "bucket", "bits").agg(F.transform(F.array_sort(F.collect_list(entry)), lambda e: e["word"]).alias("words"))
    # a small file is few tasks, and each row meets every bucket
    once = items.select("item_id").repartition("item_id").select("item_id", *[family_value(F.col("item_id"), i, cfg.linear_hash).alias(f"_y{i}") for i in range(cfg.h)])
    marked = F.lit(True)
    for i in range(cfg.h):
        at = F.col(f"_y{i}") % F.col("bits")
        marked = marked & (F.getbit(F.col("words")[F.floor(at / WORD).cast("int")], (at % WORD).cast("int")) == 1)
    return once.join(F.broadcast(arrays), marked).select("list_id", "bucket", "item_id")
