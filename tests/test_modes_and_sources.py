"""Modes that differ in plan, resumed runs, experiments, edge numbers, the data source and the table function."""

import threading
import time

import pytest
from pyspark.sql import functions as F

from edgemine.functions.canonical import canonical, last_edges
from edgemine.model import ParallelPolicy
from edgemine.operators.extend import extend
from edgemine.operators.prepare import incidence, labelled_edges, normalize_edges
from edgemine.plans import experiments, metrics, schedule
from edgemine.plans.miner import mine
from edgemine.sources.datasource import register as register_source
from edgemine.sources.edge_list import text_of, write_lines, write_result
from edgemine.streaming.edges import counted
from tests.test_miner import MIX, graph


def test_edge_numbers_never_collide(spark):
    big = 1 << 33
    rows = [(1, big, "a"), (big, 1, "b"), (2, 3, "a"), (2 + (1 << 31), 3, "a"), (3, 3, "a"), (2, 3, "z")]
    got = normalize_edges(spark.createDataFrame(rows, "src bigint, dst bigint, name string")).collect()
    assert {(r.src, r.dst, r.name) for r in got} == {(1, big, "a"), (2, 3, "a"), (3, 2 + (1 << 31), "a")}
    assert len({r.eid for r in got}) == 3


def test_last_edges_by_hand():
    assert last_edges(canonical((0, 0, 0), ((0, 1, 0), (1, 2, 0))).code) == (0, 1)  # either end of a path
    assert last_edges(canonical((0, 0, 0), ((0, 1, 0), (1, 2, 0), (0, 2, 0))).code) == (0, 1, 2)  # any side of a triangle
    code = canonical((0, 1, 2), ((0, 1, 0), (1, 2, 0))).code
    assert last_edges(code) == (1,)  # only what makes the pattern its parent's child


def test_a_step_of_one_pattern_is_one_task_or_several(spark):
    g = graph(spark, MIX)
    inc = incidence(g, labelled_edges(g))
    rows = spark.createDataFrame([(1, 1, [i], [1, 2]) for i in range(40)], "pid bigint, comp bigint, emap array<bigint>, vmap array<bigint>")
    assert extend(rows.coalesce(1), inc, small=True).rdd.getNumPartitions() == 1
    assert extend(rows.repartition(3), inc, small=True).rdd.getNumPartitions() == 3
    serial = mine(g, 2, support="exact", parallel=experiments.SERIAL)
    for mode, order in (("high", "depth"), ("low", "breadth"), ("both", "depth")):
        assert mine(g, 2, support="exact", order=order, parallel=experiments.policy_of(mode, 2)).fingerprint() == serial.fingerprint()
    assert mine(g, 2, support="exact", parallel=ParallelPolicy(high=False, chunk=2)).fingerprint() == serial.fingerprint()
    with pytest.raises(ValueError):
        experiments.policy_of("all", 2)


def test_fixed_workers_stay_with_their_depth():
    """Two roots on two workers: the long root's children find no free worker, though the short root's worker has nothing to do."""
    busy, most, lock = [0], [0], threading.Lock()

    def work(n):
        with lock:
            busy[0] += n >= 10
            most[0] = max(most[0], busy[0])
        time.sleep(0.02)
        with lock:
            busy[0] -= n >= 10
        return [10, 11, 12, 13] if n == 1 else []

    assert schedule.run(None, [1, 2], work, "fixed", 2) == 6 and most[0] == 1
    assert schedule.run(None, [1, 2], work, "queue", 2) == 6 and most[0] == 2


def test_a_stopped_run_goes_on(spark, tmp_path):
    g = graph(spark, MIX)
    whole = mine(g, 1, support="exact").fingerprint()
    mine(g, 1, support="exact", max_edges=2, checkpoint_dir=f"{tmp_path}/a")
    again = mine(g, 1, support="exact", checkpoint_dir=f"{tmp_path}/a")
    assert again.fingerprint() == whole
    assert mine(g, 1, support="exact", checkpoint_dir=f"{tmp_path}/a").fingerprint() == whole
    with pytest.raises(ValueError):
        mine(g, 2, support="exact", checkpoint_dir=f"{tmp_path}/a")
    with pytest.raises(ValueError):
        mine(g, 1, order="depth", checkpoint_dir=f"{tmp_path}/a")


def test_experiments_and_stage_costs(spark):
    g = graph(spark, MIX)
    runs = experiments.mode_runs(g, "mix", 2, modes=("high",), workers=(2,))
    table = {r["mode"]: r for r in experiments.speedups(spark, runs).collect()}
    assert table["serial"].speedup == 1 and table["high"].workers == 2
    assert {r["fingerprint"] for r in experiments.schedules(g, 2)} == {runs[0]["fingerprint"]}
    profile = experiments.phases(spark, g, 2, workers=(2,))
    stages = profile["low on 2"]
    assert stages and all(s["longest_ms"] >= s["median_ms"] and s["tasks"] > 0 for s in stages)
    assert {r.part for r in metrics.profile_table(spark, profile).collect()} == {"parallel", "merge"}


def test_data_source_reads_what_was_written(spark):
    register_source(spark)
    g = graph(spark, MIX)
    path = write_lines(text_of(g))
    v = spark.read.format("labeled_graph").option("part", "vertices").load(path)
    e = spark.read.format("labeled_graph").option("part", "edges").load(path)
    assert {(r.vid, r.name) for r in v.collect()} == set(MIX[0].items())
    assert {(r.src, r.dst, r.name) for r in e.collect()} == set(MIX[1])
    bad = write_lines(spark.createDataFrame([("x 1 2",)], "value string"))
    with pytest.raises(Exception, match="neither"):
        spark.read.format("labeled_graph").load(bad).collect()


def test_table_function_against_the_miner(spark):
    from edgemine.plans.sqlapi import register

    register(spark)
    g = graph(spark, MIX)
    labelled_edges(g).createOrReplaceTempView("mix_edges")
    got = spark.sql("SELECT k, code, sum(n_emb) n, sum(support) s FROM mine_patterns(TABLE(SELECT comp, eid, src, dst, slabel, elabel, dlabel FROM mix_edges) PARTITION BY (comp), 3) GROUP BY k, code HAVING sum(support) >= 2")
    want = {(r.k, r.code, r.n_emb, r.support) for r in mine(g, 2, support="exact", max_edges=3).patterns.collect()}
    assert {tuple(r) for r in got.collect()} == want


def test_counts_of_a_stream_over_several_batches(spark, tmp_path):
    for n in range(4):
        spark.createDataFrame([(i, i - 1, "a", "ab"[i % 2]) for i in range(n, n + 6)], "eid long, src long, la string, lb string").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema("eid long, src long, la string, lb string").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    assert {(r.la, r.lb, r.support) for r in counted(stream, f"{tmp_path}/counts").collect()} == {("a", "a", 12), ("a", "b", 12)}


def test_sink_keeps_what_is_there(spark, tmp_path):
    rows = spark.createDataFrame([(1, "x"), (2, "y")], "k int, code string")
    write_result(rows, f"{tmp_path}/p")
    with pytest.raises(Exception, match="exists"):
        write_result(rows, f"{tmp_path}/p")
    assert spark.read.parquet(f"{tmp_path}/p").where(F.col("k") == 2).collect()[0].code == "y"
