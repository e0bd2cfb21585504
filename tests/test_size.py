"""What grows with the lists: results stay those of a plain count, and rows are not multiplied on the way."""

from collections import Counter

import pytest
from pyspark.sql import functions as F

from listrank import queries as q
from listrank import workloads as w
from listrank.operators import sketch
from listrank.plans import baselines, methods
from listrank.sources.generators import expand_queries
from listrank.sources.indexes import finish
from listrank.sources.store import stored_index


def shuffled(spark) -> int:
    """Rows written to shuffles so far in this session."""
    sc = spark.sparkContext
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
    return sum(stages.apply(i).shuffleWriteRecords() for i in range(stages.size()))


def test_expansion_counts_common_items_without_a_row_for_each_query(spark):
    lists = {f"l{n}": set(range(0, 300, n)) for n in range(1, 9)}
    index = finish(spark.createDataFrame([(name, i, 1 + (i * 7919) % 1_000_000) for name, items in lists.items() for i in items], "list_id string, item_id long, score_u long"))
    asked = {q: ("l1", f"l{2 + q % 7}") if q % 2 else (f"l{2 + q % 7}",) for q in range(1, 131)}  # more than one word of bits
    queries = spark.createDataFrame([(q, 5, name, 1) for q, names in asked.items() for name in names], "qid int, k int, list_id string, weight int")
    index.postings.count()
    before = shuffled(spark)
    got = {}
    for r in expand_queries(index, queries, most=4).collect():
        got.setdefault(r["qid"], []).append(r["list_id"])
    rows = shuffled(spark) - before
    want = {}
    for q, names in asked.items():
        own = set().union(*(lists[n] for n in names))
        co = Counter({n: len(own & items) for n, items in lists.items() if n not in names})
        best = sorted((n for n in co if co[n]), key=lambda n: (-(co[n] * 1_000_000 // len(lists[n])), -len(lists[n]), n))
        want[q] = sorted([*names, *best[: min(4 - len(names), len(names) * (1 + q % 4) // 2)]])
    assert {q: sorted(names) for q, names in got.items()} == want
    # a row for each query and item of l1 alone were 65 x 300
    assert rows < 65 * 300, rows


SMALLEST = "/root/testdata/sf0.001"


def test_probing_indexes_one_list_and_makes_no_row_for_each_hash(spark, monkeypatch):
    monkeypatch.setattr(w, "_INDEXED", {})
    before = shuffled(spark)
    got = sorted(map(tuple, q.QUERIES["bloom_probe"](spark, SMALLEST).collect()))
    alone = shuffled(spark) - before
    index = w.indexed(spark, SMALLEST, "parts")
    one = index.sketch.where("is_high and list_id = 'name:ring'").select("list_id", "bucket", "bits")
    items = w.table(spark, SMALLEST, "part").select(F.col("p_partkey").alias("item_id"))
    want = sketch.probe(index.filters, items.join(F.broadcast(one), F.lit(True)), q.BASE).select("list_id", "bucket", "item_id")
    assert got and got == sorted(map(tuple, want.collect()))
    assert got == sorted(map(tuple, q.QUERIES["bloom_probe"](spark, SMALLEST).collect()))  # from the index of all lists
    # the suppliers' lists alone have more entries
    assert alone < index.lists.postings.count(), alone


@pytest.mark.parametrize("held", [0, 1 << 20])
def test_all_items_against_all_buckets(spark, monkeypatch, held):
    monkeypatch.setattr(sketch, "HELD_WORDS", held)  # 0: too many words to broadcast
    index = w.indexed(spark, SMALLEST, "parts")
    buckets = index.sketch.where("is_high and list_id in ('name:ring', 'name:red')").select("list_id", "bucket", "bits")
    items = spark.range(-50, 400).select(F.col("id").alias("item_id"))
    want = sketch.probe(index.filters, items.join(F.broadcast(buckets), F.lit(True)), q.BASE).select("list_id", "bucket", "item_id")
    assert sorted(map(tuple, sketch.probe_all(index.filters, items, buckets, q.BASE).collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("method", [baselines.ship_all, baselines.batched_ta])
def test_exact_totals_shuffle_each_list_once_for_all_queries(spark, method):
    lists = {f"l{n}": {i: 1 + (i * 7919 * n) % 1_000_000 for i in range(0, 3_000, n)} for n in range(1, 5)}
    plain = finish(spark.createDataFrame([(name, i, s) for name, own in lists.items() for i, s in own.items()], "list_id string, item_id long, score_u long"))
    index = methods.prepare(stored_index(plain))
    asked = {q: ("l1", f"l{2 + q % 3}") for q in range(1, 31)}
    queries = w.batch(spark, asked, 5)
    before = shuffled(spark)
    got = sorted((r["qid"], r["rank"], r["item_id"], r["total_u"]) for r in method(index, queries).result.collect())
    rows = shuffled(spark) - before
    want = []
    for q, names in asked.items():
        totals = Counter()
        for n in names:
            totals.update(lists[n])
        want += [(q, r, i, t) for r, (i, t) in enumerate(sorted(totals.items(), key=lambda x: (-x[1], x[0]))[:5], 1)]
    assert got == want
    # a row for each query and item were 30 x 3,000
    assert rows < 30_000, rows
