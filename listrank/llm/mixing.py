"""Mixing sources to target weights by Poisson replication (DataFrame functions only).

A source of size s and target weight w in a mix of total size t has the repetition rate w * t / s.
Each document draws its number of copies from the Poisson distribution with that mean: a hash of
seed and id gives a uniform number, and the count is the number of steps of the cumulative
distribution that do not exceed it (large rates add up several such draws). The copies are exploded and dealt over all partitions by a
hash of seed, id and copy number, and put in the order of that hash: a global shuffle that needs no
sampling pass, that any lost task repeats exactly, and that no hot source can skew.

Defined results: a null source is a source of its own; a null or empty text has size 1 (``by`` chars)
so that every source has a size; a null id draws like the id 'null'; repeated rows draw alike; an
empty table gives an empty mix; a source without a weight gets rate 0 when weights are given.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise

SEED = 42
#: Without given weights a source weighs size ** SMOOTHING.
SMOOTHING = 0.7
#: Sources up to this number are broadcast (their rates are a few hundred bytes each).
FEW_SOURCES = 10_000
HEX = 13
#: Up to this rate one draw is inverted (exp(-rate) is far from underflow); larger rates are sums of draws of their parts.
ONE_DRAW = 600


def uniform(seed: int, *parts: Column) -> Column:
    """A number in [0, 1) from 52 bits of the md5 of seed and parts."""
    text = F.concat_ws(":", F.lit(str(seed)), *[F.coalesce(p.cast("string"), F.lit("null")) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, HEX), 16, 10).cast("bigint") / F.lit(float(1 << 4 * HEX))


def rates(docs: DataFrame, source_col: str = "source", text_col: str = "text", weights: dict[str, float] | None = None, total: float | None = None, by: str = "chars", smoothing: float = SMOOTHING) -> DataFrame:
    """(source, size, rate) of every source; ``by`` is 'chars' or 'docs', ``total`` the size of the mix (default: of the input)."""
    size = F.lit(1) if by == "docs" else F.greatest(F.length(F.coalesce(F.col(text_col), F.lit(""))), F.lit(1))
    sizes = docs.groupBy(F.col(source_col).alias("source")).agg(F.sum(size.cast("bigint")).alias("size"))
    sizes = materialise(sizes)
    if weights is None:
        sizes = sizes.withColumn("weight", F.pow(F.col("size").cast("double"), F.lit(smoothing)))
    else:
        given = F.create_map(*[F.lit(x) for k, v in weights.items() for x in (k, float(v))]) if weights else None
        sizes = sizes.withColumn("weight", F.coalesce(given[F.col("source")], F.lit(0.0)) if weights else F.lit(0.0))
    # the sum over sources is taken in source order, so that it is the same on every run
    row = sizes.agg(F.sum("size").alias("size"), F.sort_array(F.collect_list(F.struct("source", "weight"))).alias("all")).select("size", F.aggregate("all", F.lit(0.0), lambda a, x: a + x["weight"]).alias("weight")) if sizes.count() <= FEW_SOURCES else sizes.agg(F.sum("size").alias("size"), F.sum("weight").alias("weight"))
    sums = row.first()
    mix, mass = float(total if total is not None else sums["size"] or 0), float(sums["weight"] or 0)
    rate = F.col("weight") / F.lit(mass) * F.lit(mix) / F.col("size") if mass > 0 else F.lit(0.0)
    return sizes.select("source", "size", rate.alias("rate"))


def copies(rate: Column, draw: Column, most: Column) -> Column:
    """Poisson count by inversion; terms up to ``most`` are summed from the start, in order."""
    start = F.struct(F.exp(-rate).alias("term"), F.exp(-rate).alias("sum"), F.when(draw >= F.exp(-rate), 1).otherwise(0).alias("n"))

    def step(a: Column, k: Column) -> Column:
        term = a["term"] * rate / k
        total = a["sum"] + term
        return F.struct(term.alias("term"), total.alias("sum"), (a["n"] + F.when(draw >= total, 1).otherwise(0)).alias("n"))

    return F.aggregate(F.sequence(F.lit(1), most), start, step, lambda a: a["n"])


def terms_for(rate: Column) -> Column:
    """Terms of the distribution after which its tail is below 2^-52."""
    return F.ceil(rate + 12 * F.sqrt(rate) + 24).cast("int")


def drawn_copies(rate: Column, seed: int, key: Column) -> Column:
    """Poisson count of a row. A rate above ``ONE_DRAW`` is split evenly into parts that each draw by a hash of their own."""
    parts = F.ceil(rate / ONE_DRAW).cast("int")
    share = rate / parts
    split = F.aggregate(F.sequence(F.lit(1), parts), F.lit(0), lambda n, part: n + copies(share, uniform(seed, key, part), terms_for(share)))
    return F.when(rate <= ONE_DRAW, copies(rate, uniform(seed, key), terms_for(rate))).otherwise(split)


def mix(docs: DataFrame, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", weights: dict[str, float] | None = None, total: float | None = None, by: str = "chars", smoothing: float = SMOOTHING, seed: int = SEED) -> DataFrame:
    """``docs`` with each row as often as its draw says, plus copy_no, n_copies and shuffle_key, in global random order.

    These three replace columns of the same name; all others stay, whatever their names.
    """
    table = materialise(rates(docs, source_col, text_col, weights, total, by, smoothing))
    n_sources = table.count()
    right = table.select("source", "rate")
    right = F.broadcast(right) if n_sources <= FEW_SOURCES else right
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns if c not in ("copy_no", "n_copies", "shuffle_key")]).alias("row")
    base = docs.select(row, F.col(id_col).alias("key"), F.col(source_col).alias("own"))
    drawn = base.join(right, F.col("own").eqNullSafe(F.col("source")))
    counted = drawn.select("row", "key", drawn_copies(F.col("rate"), seed, F.col("key")).alias("n_copies")).where("n_copies > 0")
    out = counted.withColumn("copy_no", F.explode(F.sequence(F.lit(1), F.col("n_copies"))))
    order = F.md5(F.concat_ws(":", F.lit(f"{seed}/order"), F.coalesce(F.col("key").cast("string"), F.lit("null")), F.col("copy_no").cast("string")))
    return out.select("row.*", "n_copies", "copy_no", order.alias("shuffle_key")).repartition("shuffle_key").sortWithinPartitions("shuffle_key")


def oracle(smoothing: float = SMOOTHING, seed: int = SEED) -> str:
    """The query's rows in DuckDB's SQL (default rates; ids and sources as in the given tables)."""
    draw = f"(('0x' || substr(md5('{seed}:' || coalesce(doc_id::VARCHAR, 'null')), 1, {HEX}))::BIGINT / {float(1 << 4 * HEX)})"
    return f"""
WITH RECURSIVE sized AS (SELECT source, sum(greatest(length(coalesce(text, '')), 1))::BIGINT AS size FROM documents GROUP BY source),
weighed AS (SELECT source, size, pow(size::DOUBLE, {smoothing}) AS weight FROM sized),
sums AS (SELECT sum(size)::DOUBLE AS mix, list_reduce(list(weight ORDER BY source NULLS FIRST), lambda a, x: a + x) AS mass FROM weighed),
rated AS (SELECT source, weight / mass * mix / size AS rate FROM weighed, sums),
tail AS (SELECT ceil(max(rate) + 12 * sqrt(max(rate)) + 24)::INT AS most FROM rated),
steps(source, rate, k, term, total) AS (
  SELECT source, rate, 0, exp(-rate), exp(-rate) FROM rated
  UNION ALL SELECT source, rate, k + 1, term * rate / (k + 1), total + term * rate / (k + 1) FROM steps, tail WHERE k < most),
drawn AS (SELECT d.*, {draw} AS draw FROM documents d),
counted AS (SELECT d.doc_id, d.source, d.text, (SELECT count(*) FROM steps s WHERE s.source IS NOT DISTINCT FROM d.source AND s.total <= d.draw)::INT AS n_copies FROM drawn d),
copied AS (SELECT doc_id, source, text, n_copies, unnest(range(1, n_copies + 1))::INT AS copy_no FROM counted WHERE n_copies > 0)
SELECT doc_id, source, copy_no, n_copies, md5('{seed}/order:' || coalesce(doc_id::VARCHAR, 'null') || ':' || copy_no) AS shuffle_key, text FROM copied"""
