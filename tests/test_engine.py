"""The hand fixture with its intermediate numbers, closed forms, plans and properties."""

import math

import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from listrank import workloads as w
from listrank.functions.bloom import best_hashes, bloom_bits, bloom_fpp, load_factor
from listrank.operators import measures
from listrank.plans import baselines, methods
from listrank.plans.config import Clock, Config
from listrank.plans.optimizer import column_probability, estimate_savings
from listrank.sources.generators import mass_position
from listrank.sources.indexes import finish, import_lists, positions
from listrank.sources.store import stored_index

LISTS = {
    "A": [(1, 0.95), (2, 0.90), (3, 0.62), (4, 0.55), (5, 0.40), (6, 0.18), (7, 0.10)],
    "B": [(2, 0.92), (8, 0.85), (3, 0.65), (1, 0.45), (9, 0.35), (5, 0.15)],
    "C": [(10, 0.98), (3, 0.88), (2, 0.60), (4, 0.52), (1, 0.30), (8, 0.12)],
}
CFG = Config(k=2, n_buckets=5, linear_hash=True, fpp_round2=1 - math.exp(-1 / 3.99999))


@pytest.fixture(scope="module")
def small(spark):
    rows = [(name, i, round(s * 1_000_000)) for name, entries in LISTS.items() for i, s in entries]
    return methods.prepare(finish(spark.createDataFrame(rows, "list_id string, item_id bigint, score_u bigint"), 5), CFG)


@pytest.fixture(scope="module")
def asked(spark):
    return w.batch(spark, {1: ("A", "B", "C")}, 2)


def answer(run):
    return [(r["item_id"], r["total_u"]) for r in run.result.orderBy("rank").collect()]


def test_sketch(small):
    got = {(r["list_id"], r["bucket"]): (r["freq"], r["avg_u"], r["is_high"]) for r in small.sketch.collect()}
    assert got["A", 4] == (2, 925_000, True) and got["B", 4] == (2, 885_000, True) and got["C", 4] == (2, 930_000, True)
    assert got["A", 0] == (2, 140_000, False) and ("C", 3) not in got and got["C", 2] == (2, 560_000, False)


def test_first_round(small, asked):
    e = methods.first_round(small, asked, CFG)
    assert [(r["item_id"], r["total_u"]) for r in e.estimate.orderBy("rank").collect()] == [(2, 2_205_000), (10, 1_750_000)]
    limits = e.limits.first()
    assert limits["t_hat"] == 1_750_000 and limits["cut_bucket"] == 2


def test_two_rounds(small, asked):
    run = methods.sketch2(small, asked)
    assert answer(run) == [(2, 2_420_000), (3, 2_150_000)]
    assert run.frames["candidates"].count() == 9
    assert run.trace.where("msg_kind = 'pairs'").agg(F.sum("n_units")).first()[0] == 9


def test_three_rounds(small, asked):
    literal = methods.sketch3(small, asked)
    assert literal.frames["lengths"].first()["b"] == 8 and literal.frames["candidates"].count() == 6
    assert literal.frames["columns"].count() == 0
    assert answer(literal) == [(2, 2_420_000), (10, 980_000)]
    truth = baselines.ship_all(small, asked).result
    assert measures.recall(literal.result, truth).first()["recall"] == 0.5
    assert abs(measures.score_error(literal.result, truth).first()["score_error"] - 0.272093) < 1e-6
    assert measures.footrule(literal.result, truth, 2).first()["footrule_sum"] == 2
    by_count = methods.sketch3(small, asked, CFG.but(column_rule="count", count=2))
    assert {r["pos"] for r in by_count.frames["columns"].collect()} == {0, 7} and by_count.frames["refined"].count() == 4
    credited = methods.sketch3(small, asked, CFG.but(credit_known=True))
    assert {r["pos"] for r in credited.frames["columns"].collect()} == {0, 1} and credited.frames["refined"].count() == 3
    assert answer(credited) == [(2, 2_420_000), (3, 2_150_000)]
    whole = methods.sketch3(small, asked, CFG.but(candidate_scope="all"))
    assert whole.frames["lengths"].first()["b"] == 12
    assert {r["pos"] for r in whole.frames["columns"].collect()} == {1, 8} and whole.frames["refined"].count() == 6


def test_baselines(small, asked):
    exact = [(2, 2_420_000), (3, 2_150_000)]
    for method in (baselines.ship_all, baselines.uniform3, baselines.batched_ta, baselines.ta_local, baselines.remote_ta):
        assert answer(method(small, asked)) == exact, method.__name__
    three = baselines.uniform3(small, asked)
    assert three.frames["limits"].first()["t_hat"] == 980_000 and {r["item_id"] for r in three.frames["survivors"].collect()} == {2, 3}
    assert three.trace.where("round = 3").agg(F.sum("random_acc")).first()[0] == 0
    ta = baselines.batched_ta(small, asked)
    cost = measures.accesses(ta.trace).first()
    assert ta.frames["stops"].first()["stop"] == 2 and (cost["sorted_acc"], cost["random_acc"]) == (12, 10)
    assert baselines.ta_local(small, asked).frames["stops"].first()["stop"] == 3
    assert baselines.nra_local(small, asked).frames["depths"].first()["depth"] == 4


def test_pruned_search_without_pruning_is_the_search(small, asked):
    """The same answer, depth and accesses for delta 0; pruning reads no deeper and looks nothing up."""
    whole, same, cut = baselines.nra_local(small, asked), baselines.nra_pruned(small, asked, 0.0), baselines.nra_pruned(small, asked, 0.3)
    depth = lambda run: run.frames["depths"].first()["depth"]
    assert answer(same) == answer(whole) and depth(same) == depth(whole) == 4
    assert measures.accesses(same.trace).first()["sorted_acc"] == measures.accesses(whole.trace).first()["sorted_acc"]
    assert depth(cut) <= depth(whole) and measures.accesses(cut.trace).first()["random_acc"] == 0


def test_closed_forms():
    assert column_probability(3, 2, 4) == 0.15625 and abs(column_probability(5, 3, 16) - 0.002218) < 1e-6
    s, c = estimate_savings(3, 3, 12, 2), estimate_savings(3, 3, 12, 2, mode="conditional")
    assert s.pairs_direct == 9 and s.pairs_reduced == 1.40625 and c.pairs_reduced == 3.9375
    assert estimate_savings(3, 3, 12, 2, Config(map_kind="bit")).bytes_maps == 4.5
    assert abs(load_factor(0.06) - 16.16) < 0.01 and abs(load_factor(0.004) - 249.5) < 0.1
    assert best_hashes(0.004) == 8 and abs(bloom_bits(1000, 0.004, 8) / 1000 - 11.5) < 0.1
    assert bloom_fpp(1000, bloom_bits(1000, 0.004, 8), 8) <= 0.0041


def test_clock(spark):
    rows = spark.createDataFrame([(0.0,), (1024.0,), (11264.0,)], "b double").select(measures.net_ms(F.col("b"), Clock()).alias("ms"))
    assert [round(r["ms"], 4) for r in rows.collect()] == [0.0, 150.0, 252.4]


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def scans(df):
    """The partition filters of every scan of stored postings in a plan."""
    lines = df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted")).splitlines()
    out = []
    for k, line in enumerate(lines):
        if "Scan parquet" in line and line.startswith("("):
            block = "\n".join(lines[k : k + 9]).split("\n\n")[0]
            if "postings_100" in block:
                out.append(block[block.index("PartitionFilters") :].splitlines()[0] if "PartitionFilters" in block else "")
    return out


def test_every_scan_is_pruned_by_slot(spark):
    """Folders of other lists are not read, whatever the method; cuts and first replies prune buckets besides."""
    index = w.indexed(spark, "/root/testdata/sf0.001", "text")
    asked = w.queries_of(spark, "text")
    for method in (baselines.ship_all, baselines.batched_ta, baselines.uniform3, methods.sketch2, methods.sketch3):
        found = scans(method(index, asked).result)
        assert all("dynamicpruning" in f and "slot" in f for f in found), method.__name__
    assert all("bucket" in f for f in scans(methods.sketch2(index, asked).result))
    assert scans(baselines.ship_all(index, asked).result)


def test_best_totals_are_kept_task_by_task(spark):
    index = w.indexed(spark, "/root/testdata/sf0.001", "text")
    asked = w.queries_of(spark, "text")
    for method in (baselines.ship_all, methods.sketch2, baselines.uniform2):
        assert "WindowGroupLimit" in plan_of(method(index, asked).result), method.__name__


def test_slots_change_no_answer(spark):
    index = w.indexed(spark, "/root/testdata/sf0.001", "text")
    asked = w.queries_of(spark, "text")
    lists = stored_index(index.lists, slots=7)
    assert lists.slots == 7 and lists.postings.select("slot").distinct().count() == 7
    dealt = methods.TopKIndex(lists, index.sketch, index.filters, index.cfg)
    rows = lambda run: sorted(tuple(r) for r in run.result.select("qid", "rank", "item_id", "total_u").collect())
    for method in (methods.sketch3, baselines.uniform3):
        assert rows(method(dealt, asked)) == rows(method(index, asked)), method.__name__


def test_positions_without_a_window_over_a_list(spark):
    rows = spark.range(5_000).select((F.col("id") % 3).cast("string").alias("g"), (F.col("id") * 7919 % 101).alias("s"), F.col("id").alias("i"))
    got = positions(rows, "g", [F.col("s").desc(), F.col("i")])
    want = rows.withColumn("rnk", F.row_number().over(Window.partitionBy("g").orderBy(F.col("s").desc(), "i")))
    assert got.exceptAll(want).isEmpty() and got.count() == 5_000


def test_mass_positions():
    for n, theta, share in ((5_000, 0.7, 0.3), (20_000, 1.0, 0.5), (3_000, 0.3, 1.0), (50, 0.7, 0.1)):
        mass = [i**-theta for i in range(1, n + 1)]
        run, at = 0.0, 0
        while run < share * sum(mass) - 1e-9:
            run += mass[at]
            at += 1
        assert abs(mass_position(n, theta, share) - at) <= (share == 1.0)


def test_lists_come_from_files_of_any_form(spark, tmp_path):
    rows = spark.createDataFrame([("a", 1, 0.5), ("a", 2, 1.0), ("b", 1, 0.25), ("b", None, 0.5), ("b", 3, 1.5), ("a", 1, 0.4)], "list_id string, item_id bigint, score double")
    for form in ("parquet", "csv", "json", "orc"):
        rows.write.format(form).save(str(tmp_path / form))
        got = import_lists(spark, str(tmp_path / form), form).postings.select("list_id", "item_id", "score_u", "rnk").collect()
        assert sorted(map(tuple, got)) == [("a", 1, 500_000, 2), ("a", 2, 1_000_000, 1), ("b", 1, 250_000, 1)], form


def test_scan_prunes_buckets(spark):
    """The cut reaches the scan as partition pruning, and nothing leaves the JVM."""
    index = w.indexed(spark, "/root/testdata/sf0.001", "text")
    run = methods.sketch2(index, w.queries_of(spark, "text"))
    plan = plan_of(run.result)
    assert "dynamicpruning" in plan and "Python" not in plan and "CartesianProduct" not in plan


def test_edges(spark, small):
    odd = w.batch(spark, {1: ("A", "A", "nowhere"), 2: ("C",), 3: ("nowhere",)}, 50)
    run = methods.sketch2(small, odd)
    got = {q: [(r["item_id"], r["total_u"]) for r in run.result.where(f"qid = {q}").orderBy("rank").collect()] for q in (1, 2, 3)}
    assert got[1] == [(i, round(s * 1_000_000)) for i, s in LISTS["A"]] and len(got[2]) == 6 and got[3] == []


def test_uniform_cut_is_lossless_and_shapes_hold(spark):
    index = w.indexed(spark, "/root/testdata/sf0.001", "years")
    asked = w.queries_of(spark, "years")
    exact = answer(baselines.ship_all(index, asked))
    three = baselines.uniform3(index, asked)
    assert answer(three) == exact
    assert three.frames["limits"].first()["t_hat"] <= exact[-1][1]
    assert answer(baselines.uniform3(index, asked, compress=True)) == exact
