"""The ten-hook plan: grouping by sorting, its traps, and the model of its hidden parts."""

import subprocess
import sys

import pyarrow as pa
import pyarrow.compute as pc
import pytest
from pyspark.sql import functions as F

from splitforge import measures
from splitforge.catalog import table
from splitforge.operators import pipeline, trace
from splitforge.operators.pipeline import JobHooks
from splitforge.workloads import jobs


def _runs(spark, order):
    rows = spark.createDataFrame([(0, 5), (0, 1), (0, 3), (0, 3), (2, 4), (2, 2), (2, 6), (2, 3)], "split_id int, k int")

    def reduce_group(t: pa.Table) -> pa.Table:
        return pa.table({"split_id": t.column("split_id").slice(0, 1), "n": pa.array([len(t)], pa.int64())})

    hooks = JobHooks(map_item=lambda r: r, route_key=lambda n: F.pmod("split_id", F.lit(n)), order_key=order, group_key=["split_id"], reduce_group=reduce_group, reduce_schema="split_id int, n long")
    return sorted((r.split_id, r.n) for r in pipeline.run_job(rows, hooks, 2).collect())


def test_ordering_by_key_alone_shatters_splits(spark):
    assert len(_runs(spark, [F.col("k")])) > 2
    assert _runs(spark, [F.col("split_id"), F.col("k")]) == [(0, 4), (2, 4)]


def test_routing_is_modulo(spark):
    got = spark.range(8).select(F.pmod("id", F.lit(3)).alias("r")).collect()
    assert [r.r for r in got] == [0, 1, 2, 0, 1, 2, 0, 1]


def test_runs_over_batch_edges():
    def total(t: pa.Table) -> pa.Table:
        return pa.table({"k": t.column("k").slice(0, 1), "s": pa.array([pc.sum(t.column("v")).as_py()])})

    batches = [pa.record_batch({"k": [1, 1], "v": [1, 2]}), pa.record_batch({"k": [1, 2], "v": [3, 4]}), pa.record_batch({"k": [2], "v": [5]})]
    out = pa.Table.from_batches(list(pipeline.group_runs(["k"], total)(iter(batches))))
    assert out.to_pydict() == {"k": [1, 2], "s": [6, 9]}


def test_map_only_job_has_no_shuffle(spark, sf):
    job = pipeline.run_job(table(spark, sf, "orders"), JobHooks(map_item=[F.col("o_orderkey")]))
    assert measures.exchanges(job) == 0
    with pytest.raises(ValueError):
        pipeline.run_job(table(spark, sf, "orders"), JobHooks())


def test_items_and_concatenation(spark, sf):
    items = pipeline.read_items(table(spark, sf, "nation"))
    assert items.columns == ["offset", "record"]
    both = items.select(pipeline.concat_items("record", "record", ["n_name"], ["n_regionkey"]).alias("x"))
    assert both.select("x.*").columns == ["n_name", "n_regionkey"]


def test_one_file_a_reducer(spark, sf, tmp_path):
    pipeline.write(table(spark, sf, "orders"), str(tmp_path / "out"), 3)
    assert len(list((tmp_path / "out").glob("part-*"))) == 3


def test_worked_plan():
    rows = trace.job_plan_rows(4, 2, 4, 6)
    fetches = [r for r in rows if r[1] == "fetch"]
    assert len(fetches) == trace.fetch_ops(4, 2) == 8
    stores = {m: sum(r[1] == "store_spill" and r[2] == m for r in rows) for m in range(1, 5)}
    assert stores == {1: 3, 2: 1, 3: 1, 4: 1}
    assert trace.splits_of(6, 4, (1, 5))[0] == [1, 5]
    assert sorted(b for s in trace.splits_of(6, 4) for b in s) == [1, 2, 3, 4, 5, 6]


def test_spills_and_merges():
    assert trace.spills(100, 50) == 3 and trace.spills(10, 50) == 1
    assert [trace.merge_uses_pre_reduce(n) for n in (1, 2, 3)] == [False, False, True]
    assert "merge" not in trace.map_subplan(1)
    assert trace.map_subplan(2).count("pre_reduce") == 2 and trace.map_subplan(3).count("pre_reduce") == 4
    assert trace.reduce_subplan(8, 4).count("merge_to_disk") == 2
    assert trace.local_fetches([0, 1, 2, 0], [0, 3]) == 2


def test_replicas_are_on_different_nodes():
    for nodes in (3, 4, 10):
        placed = trace.place(12, nodes, 3)
        assert len(placed) == 36
        for b in range(12):
            assert len({n for x, _, n in placed if x == b}) == 3


def test_a_retried_task_gives_the_same_rows():
    """A job whose tasks fail on their first attempt, in a session that retries."""
    code = """
from pyspark import TaskContext
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local[2,3]").config("spark.ui.enabled", "false").config("spark.sql.execution.arrow.maxRecordsPerBatch", "10").getOrCreate()
def fragile(batches):
    for k, b in enumerate(batches):
        if k and TaskContext.get().attemptNumber() == 0:
            raise RuntimeError("lost half-way")
        yield b
assert sorted(r.id for r in spark.range(0, 100, 1, 2).mapInArrow(fragile, "id long").collect()) == list(range(100))
print("same rows")
"""
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, timeout=120)
    assert "same rows" in out.stdout, out.stderr[-2000:]


def test_fault_models():
    assert measures.slowdown(100, 150) == (-50, 50)
    assert measures.break_even(100, 7) == 15 and measures.break_even(1, 0) == float("inf")
    for size in (500, 2000):
        assert measures.makespan(size, 60_000, 10, 5.0, "push") > measures.makespan(size, 60_000, 10, 5.0, "replica")
    assert measures.recovery_rows(60_000, 500, 10) == measures.recovery_rows(60_000, 500, 10)
    cost = measures.recovery_bytes(100, 4, 2, 0.5)
    assert cost["pull"] > cost["push"]
    assert set(measures.load_phases({"copy": lambda: 1, "index": lambda: 2})) == {"copy", "index"}


def test_plan_of_a_job_follows_the_table(spark, tmp_path):
    """Two splits of one block and of two, of 100 and 1,500 kept lines: one and four spills."""
    lines = [(k % 200, 30.0) for k in range(100)] + [(500 + k % 500, 30.0) for k in range(1500)] + [(1, 20.0)] * 2000
    spark.createDataFrame(lines, "l_orderkey long, l_quantity double").write.parquet(str(tmp_path / "lineitem.parquet"))
    found = {(r.subplan, r.op): r.n for r in jobs.job_plan_ops(spark, str(tmp_path)).collect()}
    assert [found[x] for x in (("load", "store"), ("map", "scan"), ("map", "store_spill"), ("map", "group"), ("map", "merge"), ("shuffle", "fetch"), ("reduce", "reduce"))] == [3, 2, 5, 6, 1, 4, 2]


def test_plan_over_splits_is_the_worked_plan(spark):
    splits = spark.createDataFrame([(0, 0, 2, 120), (1, 2, 2, 40), (2, 4, 1, 1), (3, 5, 1, 0)], "split_id long, first_block long, blocks long, items long")
    for replicas in (1, 3):
        got = sorted(tuple(r) for r in trace.job_plan_over(splits, 2, 50, replicas).select("subplan", "op", "instance").collect())
        assert got == sorted(r[:3] for r in trace.job_plan_rows(4, 2, 4, 6, replicas))


def test_slowdown_follows_the_table(spark, tmp_path):
    """Nodes 0, 1 and 12 % 10 hold 9, 18 and 27 lines; the lost node's lines are shared by nine."""
    lines = [(k,) for k, n in ((0, 9), (1, 18), (12, 27)) for _ in range(n)]
    spark.createDataFrame(lines, "l_orderkey long").write.parquet(str(tmp_path / "lineitem.parquet"))
    found = {r.node: (r.normal, r.failure) for r in jobs.slowdown(spark, str(tmp_path)).collect()}
    assert found == {0: (27, 28), 1: (27, 29), 2: (27, 21)}
