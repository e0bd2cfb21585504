"""The collections and query batches of the experiments, on the given tables."""

from __future__ import annotations

import random
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.sketch import build_filters, build_sketch, rebucket
from .plans.config import Config
from .plans.methods import TopKIndex
from .sources.generators import mass_position, overlap_lists, zipf_rescore
from .sources.indexes import ListIndex, build_attribute_index, build_measure_index, build_similarity_index, build_text_index, rebucketed
from .sources.store import stored, stored_index

K = 20
#: Lists that an expanded query has at most.
MOST_LISTS = 18
#: What is no text of a page.
PAGE_MARKUP = r"(?is)<script.*?</script>|<style.*?</style>|<[^>]*>"
#: Words of the four languages by how many documents hold them: many, some, few.
HEAD = tuple("in the and to en of that is a as on was er it be for this re with an".split())
MID = tuple("th by es are at ou nd from ha st ti ly ed nt or wh ble he thre tion ea thth ing sh than thon ther thor thou thha des de la".split())
TAIL = tuple("oner erha onin ering onhe anan onha onou thanea eriner oning onon erou erti aned anin onen onnt onst onti onat reou anti aner anha antion anre rere der onea onor die reen zu und au den ê ü ä ß éou".split())


def drawn(n: int, sizes: tuple[int, ...], pools: tuple[tuple[str, ...], ...], seed: int = 42) -> dict[int, tuple[str, ...]]:
    """``n`` seeded queries whose numbers of terms go through ``sizes``; each term comes from a pool drawn for it."""
    rng = random.Random(seed)
    out = {}
    for q in range(1, n + 1):
        terms: list[str] = []
        while len(terms) < sizes[(q - 1) % len(sizes)]:
            terms += [t for t in (rng.choice(rng.choice(pools)),) if t not in terms]
        out[q] = tuple(terms)
    return out


def subsets(names: tuple[str, ...], n: int, least: int = 2, seed: int = 42) -> dict[int, tuple[str, ...]]:
    """All of ``names`` as the first query, then seeded subsets."""
    rng = random.Random(seed)
    return {1: names} | {q: tuple(sorted(rng.sample(names, rng.randint(least, len(names) - 1)))) for q in range(2, n + 1)}


TEXT = drawn(50, (2, 3, 4, 5), (HEAD, MID, TAIL))
PARTS = drawn(
    20, (2, 3, 4, 5),
    (tuple(f"name:{w}" for w in "anvil blue bolt cold gear gizmo hot large new old plate red ring rod small widget".split()), tuple(f"type:{w}" for w in "STANDARD LARGE MEDIUM SMALL PROMO ECONOMY".split()), tuple(f"brand:Brand#{i}" for i in range(1, 26)), tuple(f"supp:{i}" for i in range(1, 11))),
)
YEARS = subsets(tuple(str(y) for y in range(1995, 2002)), 10)
EVENTS = subsets(("click", "error", "purchase", "signup", "view"), 10)
PRIORITIES = subsets(("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"), 10)
#: For each number of lists five random choices among ten.
OVERLAP = {10 * t + j: tuple(f"overlap:{i}" for i in sorted(random.Random(100 * t + j).sample(range(1, 11), t))) for t in range(2, 11) for j in range(5)}
DIMS = 64
VECTORS = {1: tuple(f"dim:{d}" for d in range(DIMS))} | {q: tuple(f"dim:{d}" for d in sorted(random.Random(q).sample(range(DIMS), 8))) for q in range(2, 6)}
#: Edge cases: a list twice, an unknown list, one list alone.
EDGES = {1: ("that", "that", "with"), 2: ("that", "no such word"), 3: ("this",)}


def batch(spark: SparkSession, queries: dict[int, tuple[str, ...]], k: int = K, weights: dict[str, int] | None = None) -> DataFrame:
    """(qid, k, list_id, weight) of a dictionary of queries."""
    rows = [(q, k, t, (weights or {}).get(t, 1)) for q, terms in queries.items() for t in terms]
    return spark.createDataFrame(rows, "qid int, k int, list_id string, weight int")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text(spark: SparkSession, sf_dir: str) -> ListIndex:
    return build_text_index(table(spark, sf_dir, "documents"))


def text_lm(spark: SparkSession, sf_dir: str) -> ListIndex:
    return build_text_index(table(spark, sf_dir, "documents"), score="lm")


def pages(spark: SparkSession, sf_dir: str) -> ListIndex:
    """Page text without markup, scripts and styles."""
    bare = table(spark, sf_dir, "pages").withColumn("body", F.regexp_replace("html", PAGE_MARKUP, " "))
    return build_text_index(bare, "page_id", "body")


def turns(spark: SparkSession, sf_dir: str) -> ListIndex:
    """Turns of conversations."""
    each = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1_000 + F.col("turn")).alias("turn_id"), "text")
    return build_text_index(each, "turn_id")


def parts(spark: SparkSession, sf_dir: str, only: tuple[str, ...] = ()) -> ListIndex:
    """Words of the name, type, brand and the set of suppliers of each part; an item's weight is its share of sold quantity.

    ``only`` makes these lists alone: weights still come from all lines, sets of suppliers only where one is named.
    """
    supps = [F.collect_set("l_suppkey").alias("supps")] if not only or any(n.startswith("supp:") for n in only) else []
    lines = table(spark, sf_dir, "lineitem").groupBy("l_partkey").agg(F.sum(F.round(F.col("l_quantity")).cast("bigint")).alias("sold"), *supps)
    # written once: the largest weight, the lists' sizes, the sample of the sort and the sort itself all read it
    items = stored(table(spark, sf_dir, "part").join(lines, F.col("p_partkey") == F.col("l_partkey")).select("p_partkey", "p_name", "p_type", "p_brand", "sold", *(["supps"] if supps else [])))
    most = items.agg(F.max("sold")).first()[0] or 1
    values = F.concat(
        F.transform(F.split(F.lower("p_name"), " "), lambda w: F.concat(F.lit("name:"), w)),
        F.array(F.concat(F.lit("type:"), F.split("p_type", " ")[0]), F.concat(F.lit("brand:"), F.col("p_brand"))),
        *([F.transform("supps", lambda x: F.concat(F.lit("supp:"), x.cast("string")))] if supps else []),
    )
    return build_attribute_index(items, "p_partkey", values, F.col("sold") / F.lit(float(most)), only=only)


def years(spark: SparkSession, sf_dir: str) -> ListIndex:
    lines = table(spark, sf_dir, "lineitem")
    return build_measure_index(lines, F.col("l_partkey"), F.year("l_shipdate"), F.round(F.col("l_extendedprice") * 100))


def events(spark: SparkSession, sf_dir: str) -> ListIndex:
    rows = table(spark, sf_dir, "events")
    return build_measure_index(rows, F.col("user_id"), F.col("event_type"), F.round(F.abs("value") * 10_000))


def priorities(spark: SparkSession, sf_dir: str, region: int | None = None) -> ListIndex:
    """Customers by spending in each order priority; ``region`` keeps one region's customers (a filter below the join)."""
    orders = table(spark, sf_dir, "orders")
    if region is not None:
        own = table(spark, sf_dir, "customer").join(F.broadcast(table(spark, sf_dir, "nation").where(F.col("n_regionkey") == region)), F.col("c_nationkey") == F.col("n_nationkey"))
        orders = orders.join(own.select("c_custkey"), F.col("o_custkey") == F.col("c_custkey"), "left_semi")
    return build_measure_index(orders, F.col("o_custkey"), F.col("o_orderpriority"), F.round(F.col("o_totalprice") * 100))


def vectors(spark: SparkSession, sf_dir: str) -> ListIndex:
    """Closeness to the first vector, dimension by dimension."""
    rows = table(spark, sf_dir, "embeddings")
    anchor = rows.orderBy("vec_id").select(F.slice("embedding", 1, DIMS).alias("a")).first()["a"]
    return build_similarity_index(rows, "vec_id", "embedding", list(anchor))


def overlap(spark: SparkSession, sf_dir: str, omega: int = 600, theta: float = 0.7) -> ListIndex:
    return overlap_lists(table(spark, sf_dir, "part"), "p_partkey", omega=omega, theta=theta)


def overlap_by_mass(spark: SparkSession, sf_dir: str, share: float, theta: float = 0.7) -> ListIndex:
    """Long lists over the orders' ids; the overlap reaches down to a share of a list's mass."""
    ids = table(spark, sf_dir, "orders").select("o_orderkey").distinct()
    return overlap_lists(ids, "o_orderkey", omega=max(K + 1, mass_position(ids.count(), theta, share)), theta=theta)


#: Overlap sets of the skew and correlation study: exponent and share of the mass.
LONG = {f"overlap_t{round(theta * 10):02d}_m{round(share * 100)}": (theta, share) for theta in (0.3, 0.7, 1.0) for share in (0.1, 0.3, 1.0)}

COLLECTIONS: dict[str, tuple[Callable[[SparkSession, str], ListIndex], dict]] = {
    "text": (text, TEXT),
    "text_lm": (text_lm, TEXT),
    "pages": (pages, TEXT),
    "parts": (parts, PARTS),
    "years": (years, YEARS),
    "events": (events, EVENTS),
    "priorities": (priorities, PRIORITIES),
    "vectors": (vectors, VECTORS),
    "overlap": (overlap, OVERLAP),
    "turns": (turns, {q: TEXT[q] for q in range(1, 21)}),
    "zipf03": (lambda s, d: zipf_rescore(indexed(s, d, "text").lists, 0.3), TEXT),
    "zipf07": (lambda s, d: zipf_rescore(indexed(s, d, "text").lists, 0.7), TEXT),
    "zipf10": (lambda s, d: zipf_rescore(indexed(s, d, "text").lists, 1.0), TEXT),
}

COLLECTIONS |= {name: (lambda s, d, t=theta, m=share: overlap_by_mass(s, d, m, t), {q: lists for q, lists in OVERLAP.items() if q // 10 == 5}) for name, (theta, share) in LONG.items()}

_INDEXED: dict[tuple, TopKIndex] = {}


def indexed(spark: SparkSession, sf_dir: str, name: str, cfg: Config = Config(), only: tuple[str, ...] = ()) -> TopKIndex:
    """The stored index of a collection: built once in a session, then read from files by every query.

    ``only`` names the lists that a query of ``parts`` needs; these alone are built where no index of all is there yet.
    """
    shape = (spark.sparkContext.applicationId, sf_dir, name, cfg.n_buckets, cfg.hist_form)
    if only and not any(k[: len(shape) + 1] == (*shape, ()) for k in _INDEXED):
        shape = (*shape, only)
    else:
        shape = (*shape, ())
    key = (*shape, cfg.high_policy, cfg.high_share, cfg.fpp_round1, cfg.h, cfg.linear_hash)
    if key not in _INDEXED:
        lists = next((i.lists for k, i in _INDEXED.items() if k[: len(shape)] == shape), None)
        if lists is None:
            make = COLLECTIONS[name][0]
            lists = rebucketed(make(spark, sf_dir, shape[-1]) if shape[-1] else make(spark, sf_dir), cfg.n_buckets)
            lists = stored_index(ListIndex(rebucket(lists, cfg.hist_form), lists.n_buckets))
        sketch = stored(build_sketch(lists, cfg))
        _INDEXED[key] = TopKIndex(lists, sketch, stored(build_filters(lists, sketch, cfg)), cfg)
    found = _INDEXED[key]
    return TopKIndex(found.lists, found.sketch, found.filters, cfg)


def queries_of(spark: SparkSession, name: str, k: int = K) -> DataFrame:
    return batch(spark, COLLECTIONS[name][1], k)
