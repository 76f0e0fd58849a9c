"""Layouts and their plans, the memory model, transfer schedules and streams against plain Python."""

import random
import uuid

import pytest
from pyspark.sql import functions as F

from rulenet.functions import memory as M
from rulenet.functions import parallel as P
from rulenet.operators.retrieve import retrieve
from rulenet.plans import layout as L
from rulenet.streaming import stream as S

SF = "/root/testdata/sf0.001"
ARC = "preplace long, trans long, postplace long"


def random_arcs(n, places, seed):
    rng = random.Random(seed)
    return sorted({(rng.randrange(-places, places), rng.randrange(5), rng.randrange(-places, places)) for _ in range(n)})


def reached(arcs, goals):
    """Relevant arcs with their generation, by plain search."""
    found, front, g = {}, set(goals), 0
    while front:
        new = [a for a in arcs if a[2] in front and a not in found]
        found.update((a, g) for a in new)
        front, g = {a[0] for a in new}, g + 1
    return found


def plan_of(df):
    return df._jdf.queryExecution().toString()


@pytest.fixture(scope="module")
def arcs():
    return random_arcs(400, 150, 4)


@pytest.mark.parametrize("form", ["memory", "parquet", "bucketed", "cached"])
def test_every_layout_gives_the_same_arcs(spark, arcs, form):
    grid = L.build_grid(spark.createDataFrame(arcs + arcs[:50], ARC), 4, form=form)
    got = {(r[0], r[1], r[2]): r["generation"] for r in retrieve(grid, [arcs[0][2], arcs[9][2]]).select("preplace", "trans", "postplace", "generation").collect()}
    assert got == reached(arcs, {arcs[0][2], arcs[9][2]})


def test_stored_grid_prunes_directories(spark, arcs):
    grid = L.build_grid(spark.createDataFrame(arcs, ARC), 4, form="parquet")
    for view, k in ((L.view_by_post(grid, [1]), 2), (L.view_by_pre(grid, [1]), 0)):
        assert "PartitionFilters: [" in plan_of(view) and "PartitionFilters: []" not in plan_of(view)
        assert sorted(map(tuple, view.select("preplace", "trans", "postplace").collect())) == [a for a in arcs if a[k] % 4 == 1]


def test_bucketed_table_is_not_moved(spark, arcs):
    grid = L.build_grid(spark.createDataFrame(arcs, ARC), 4, form="bucketed")
    keys = spark.createDataFrame([(a[0],) for a in arcs[:20]], "postplace long")
    plan = plan_of(grid.df.join(keys.hint("merge"), "postplace", "left_semi")).split("== Physical Plan ==")[1]
    assert plan.count("Exchange hashpartitioning") == 1  # the keys only


def test_refining_splits_buckets(spark, arcs):
    grid = L.build_grid(spark.createDataFrame(arcs, ARC), 2, form="parquet")
    fine = L.refine_grid(grid)
    rows = fine.df.collect()
    assert (fine.n_pre, fine.n_post) == (4, 4)
    assert sorted((r["preplace"], r["trans"], r["postplace"]) for r in rows) == arcs
    assert all((r["pre_bucket"], r["post_bucket"]) == (r["preplace"] % 4, r["postplace"] % 4) for r in rows)


def test_appending_twice_changes_nothing(spark, arcs):
    grid = L.build_grid(spark.createDataFrame(arcs[:300], ARC), 4, form="parquet")
    more = spark.createDataFrame(arcs[250:], ARC)
    for _ in range(2):
        grid = L.append_arcs(grid, more)
        assert sorted(map(tuple, grid.df.select("preplace", "trans", "postplace").collect())) == arcs


def test_null_ends_are_rejected(spark):
    grid = L.build_grid(spark.createDataFrame([(1, 1, None), (None, 1, 2), (1, 1, 2), (1, 1, 2)], ARC), 4)
    assert grid.df.count() == 1
    assert retrieve(L.build_grid(spark.createDataFrame([], ARC), 4), [3]).count() == 0


def test_memory_conditions():
    assert [round(M.condition1(10.0**k, form="printed"), 1) for k in (3, 4, 5, 6)] == [63.2, 200.0, 632.5, 2000.0]
    assert [round(M.condition1(10.0**k), 1) for k in (3, 4, 5, 6)] == [64.2, 201.0, 633.5, 2001.0]
    assert [round(M.condition1(10.0**k, 1.5), 1) for k in (3, 4, 5, 6)] == [78.5, 245.9, 775.6, 2450.5]
    assert [round(M.condition2(10.0**k, (10.0**k) ** 0.5), 1) for k in (3, 4, 5, 6)] == [1032.6, 10101.0, 100317.2, 1001001.0]
    for pages in (1e3, 1e5):
        for f in (1.0, 1.5):
            need = M.condition1(pages, f)
            assert M.feasible_n(pages, need - 1, f) is None
            low, high = M.feasible_n(pages, need + 50, f)
            assert abs(M.mem_one_read(pages, low, f) - need - 50) < 1e-6 and abs(M.mem_one_read(pages, high, f) - need - 50) < 1e-6
            n = M.suggest_buckets(pages, need + 500, f)
            assert M.regime(pages, need + 500, n, f) == "one_read_per_iteration"
            assert M.regime(pages, need - 1, n, f) == "multi_pass" and M.regime(pages, 3 * pages, n, f) == "all_in_memory"


@pytest.mark.parametrize("workers", [1, 2, 5, 8])
def test_cyclic_order_has_no_contention(spark, workers):
    sizes = spark.range(workers * workers).select(F.floor(F.col("id") / workers).cast("int").alias("sender"), (F.col("id") % workers).cast("int").alias("receiver"), F.lit(10).alias("rows"))
    for order, senders, makespan in (("cyclic", 1, 10 * (workers - 1)), ("same_order", workers, 10 * workers * (workers - 1))):
        schedule = P.transfer_schedule(spark, workers, order)
        assert schedule.select("sender", "receiver").distinct().count() == workers * workers
        assert {r["senders"] for r in P.contention(schedule).collect()} == {senders}
        got = P.simulate_transfers(sizes, schedule).first()
        assert (got["makespan"], got["moved"], got["kept"]) == (makespan, 10 * workers * (workers - 1), 10 * workers)


def test_stream_of_events_chains_as_the_batch(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet").where("ts is not null")
    # files in the order of time, so that the chains of all batches are those of the whole
    ordered = events.orderBy("ts", "event_id").collect()
    for k in range(3):
        part = ordered[k * len(ordered) // 3 : (k + 1) * len(ordered) // 3]
        spark.createDataFrame(part, S.EVENT).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    name = "chain" + uuid.uuid4().hex
    query = S.chain_arcs_stream(S.read_events(spark, f"{tmp_path}/in")).writeStream.format("memory").queryName(name).option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    want, last = set(), {}
    for r in ordered:
        if r["user_id"] in last:
            want.add((last[r["user_id"]], r["user_id"], r["event_id"]))
        last[r["user_id"]] = r["event_id"]
    got = [tuple(r) for r in spark.table(name).collect()]
    assert len(got) == len(want) and set(got) == want


def test_window_counts(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet")
    events.coalesce(1).write.parquet(f"{tmp_path}/in")
    name = "rates" + uuid.uuid4().hex
    S.arc_rates(S.read_events(spark, f"{tmp_path}/in"), size="1 day").writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start().awaitTermination()
    want = events.groupBy(F.window("ts", "1 day"), "event_type").count()
    assert sorted(map(tuple, spark.table(name).selectExpr("window.start", "event_type", "n").collect())) == sorted(map(tuple, want.selectExpr("window.start", "event_type", "count").collect()))


def test_relevant_set_follows_a_stream(spark, tmp_path):
    arcs = random_arcs(120, 60, 9)
    random.Random(1).shuffle(arcs)
    goals = [arcs[0][2], arcs[1][2]]
    for k in (1, 2):
        spark.createDataFrame(arcs[40 * k : 40 * (k + 1)], ARC).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    kept = S.RelevantSet(L.build_grid(spark.createDataFrame(arcs[:40], ARC), 4, form="parquet"), goals)
    stream = spark.readStream.schema(ARC).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    got = kept.follow(stream, f"{tmp_path}/state")
    assert sorted(map(tuple, got.collect())) == sorted(reached(arcs, set(goals)))


def test_stored_grid_takes_a_stream(spark, tmp_path, arcs):
    spark.createDataFrame(arcs, ARC).coalesce(1).write.parquet(f"{tmp_path}/in")
    grid = L.Grid(spark.createDataFrame([], ARC), 4, 4, "parquet", f"{tmp_path}/grid")
    S.append_stream(spark.readStream.schema(ARC).parquet(f"{tmp_path}/in"), grid, f"{tmp_path}/state").awaitTermination()
    stored = L.open_grid(spark, grid.path, 4, 4)
    assert sorted(map(tuple, stored.df.select("preplace", "trans", "postplace").collect())) == arcs
