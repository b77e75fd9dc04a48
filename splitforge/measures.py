"""Cost and accuracy measures."""

from __future__ import annotations

import math
import re
import time
from collections.abc import Callable, Sequence
from statistics import mean
from typing import TypeVar

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.ranges import KeyRange
from .layout import FOOTER_BYTES, IndexedLayout
from .operators import index
from .session import force_plan

X = TypeVar("X", float, Column)
ROW = "experiment string, variant string, measure string, value double, unit string"


def as_rows(spark: SparkSession, rows: Sequence[tuple[str, str, str, float, str]]) -> DataFrame:
    return spark.createDataFrame([(e, v, m, float(x), u) for e, v, m, x, u in rows], ROW)


# ------------------------------------------------------------------ time


def timed(run: Callable[[], object], trials: int = 3) -> float:
    """Mean wall seconds."""
    spent = []
    for _ in range(trials):
        began = time.perf_counter()
        run()
        spent.append(time.perf_counter() - began)
    return mean(spent)


def consume(df: DataFrame) -> None:
    """Run a query to its end without keeping rows."""
    df.write.format("noop").mode("overwrite").save()


def load_phases(phases: dict[str, Callable[[], object]]) -> dict[str, float]:
    """Seconds of each loading phase, once each and in order."""
    return {name: timed(run, 1) for name, run in phases.items()}


def factor(slow: float, fast: float) -> float:
    return slow / fast


def break_even(load_extra: float, saved_per_query: float) -> float:
    """Queries that repay a dearer load; infinite if nothing is saved."""
    return math.ceil(load_extra / saved_per_query) if saved_per_query > 0 else math.inf


def slowdown(normal: X, failure: X) -> tuple[X, X]:
    """(signed as written, percent by which a run with a failure is slower), of numbers or columns."""
    return (normal - failure) / normal * 100, (failure - normal) / normal * 100


def weak_scaling(spark: SparkSession, run: Callable[[str], DataFrame], sf_dirs: dict[str, str]) -> DataFrame:
    """Seconds of a query as the table grows."""
    return as_rows(spark, [("scale", name, "seconds", timed(lambda d=d: consume(run(d)), 1), "s") for name, d in sf_dirs.items()])


# ------------------------------------------------------------------ plans


def plan_text(df: DataFrame) -> str:
    return force_plan(df)._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame) -> int:
    """Shuffles of the plan as made, broadcasts not counted."""
    return len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|round|single|\w*partition)", plan_text(df)))


def sorts(df: DataFrame) -> int:
    return len(re.findall(r"(?:^|[+\-:*() \d])Sort \[", plan_text(df)))


def bucketed_scans(df: DataFrame) -> list[bool]:
    return [m == "true" for m in re.findall(r"Bucketed: (true|false)", plan_text(df))]


def _walk(plan, out: list) -> None:
    out.append(plan)
    name = plan.getClass().getSimpleName()
    inner = [plan.executedPlan()] if name == "AdaptiveSparkPlanExec" else [plan.plan()] if name.endswith("QueryStageExec") else []
    children = plan.children()
    for child in [*inner, *(children.apply(k) for k in range(children.size()))]:
        _walk(child, out)


def metrics(df: DataFrame) -> list[tuple[str, str, int]]:
    """(operator, metric, value) after running the query."""
    execution = df._jdf.queryExecution()
    execution.toRdd().count()
    nodes: list = []
    _walk(execution.executedPlan(), nodes)
    out = []
    for node in nodes:
        it = node.metrics().iterator()
        while it.hasNext():
            pair = it.next()
            out.append((node.getClass().getSimpleName(), pair._1(), pair._2().value()))
    return out


def scan_rows(df: DataFrame) -> int:
    """Rows that file scans gave out: what was read, against what was asked for."""
    return sum(v for node, name, v in metrics(df) if node == "FileSourceScanExec" and name == "numOutputRows")


def shuffle_records(df: DataFrame) -> int:
    return sum(v for node, name, v in metrics(df) if node == "ShuffleExchangeExec" and name == "shuffleRecordsWritten")


def tasks(df: DataFrame) -> int:
    """Tasks of the last stage: input partitions of a plan without shuffles."""
    return df.rdd.getNumPartitions()


# ------------------------------------------------------------------ layouts


def index_overhead(layout: IndexedLayout) -> float:
    """Payload of the directories over that of the data (eight bytes a fixed value)."""
    widths = [F.coalesce(F.octet_length(c), F.lit(0)) if t == "string" else F.lit(8) for c, t in layout.rows().dtypes]
    data = layout.rows().agg(F.sum(sum(widths, F.lit(0)))).first()[0] or 0
    held = layout.headers().agg(F.sum("index_bytes")).first()[0] or 0
    return held / data if data else 0.0


def coverage(layout: IndexedLayout, r: KeyRange) -> tuple[int, int, float]:
    """(rows in the range, splits opened, rows for each opened split)."""
    rows, opened = index.read(layout, r).count(), index.touched_splits(layout, [r]).count()
    return rows, opened, rows / opened if opened else 0.0


def footers_tile(layout: IndexedLayout) -> bool:
    """Whether splits and footers cover the file exactly, without gaps."""
    end = 0
    for f in layout.footers().orderBy("split_id").toLocalIterator():
        if f.split_start != end:
            return False
        end += f.split_bytes + FOOTER_BYTES
    return True


# ------------------------------------------------------------------ faults


def recovery_rows(layout_rows: int, split_rows: int, nodes: int, progress: float = 0.5, slots: int = 2) -> dict[str, int]:
    """Rows done again when one of ``nodes`` fails at ``progress``.

    A failed node loses its finished tasks' output and what its running tasks had done; both are
    whole splits, so larger splits lose more for each task.
    """
    splits = math.ceil(layout_rows / split_rows)
    on_node = math.ceil(splits / nodes)
    done = int(on_node * progress)
    running = min(slots, on_node - done)
    per_split = min(split_rows, layout_rows)
    return {"splits": splits, "finished_lost": done * per_split, "running_lost": running * per_split, "redone": min(layout_rows, (done + running) * per_split), "lost_per_task": per_split}


def makespan(split_rows: int, layout_rows: int, nodes: int, slow_factor: float, policy: str, slots: int = 1) -> float:
    """Finish time (in rows of one slot) with one slow node.

    ``replica``: when a node has nothing left, it runs the slow node's open task anew from a copy.
    ``push``: remaining tasks are dealt evenly, to the slow node as well.
    """
    splits = math.ceil(layout_rows / split_rows)
    if policy == "push":
        each = math.ceil(splits / (nodes * slots))
        return each * split_rows * slow_factor
    free = [0.0] * ((nodes - 1) * slots)
    slow = [0.0] * slots
    running: list[float] = []
    for _ in range(splits):
        k = min(range(len(free)), key=free.__getitem__)
        s = min(range(len(slow)), key=slow.__getitem__)
        if slow[s] < free[k]:
            slow[s] += split_rows * slow_factor
            running.append(slow[s])
        else:
            free[k] += split_rows
    for end in sorted(running, reverse=True)[: len(slow)]:  # the slow node's last tasks, once more elsewhere
        k = min(range(len(free)), key=free.__getitem__)
        again = free[k] + split_rows
        if again < end:
            free[k] = again
            slow[slow.index(end)] = again if end in slow else slow[0]
    return max(*free, *slow)


def recovery_bytes(split_bytes: int, lost_splits: int, replicas: int, local_share: float) -> dict[str, float]:
    """Network bytes after a node failure: pulling copies from other nodes against pushing work to where copies are."""
    return {"pull": float(lost_splits * split_bytes), "push": float(lost_splits * split_bytes * (1 - local_share) / max(1, replicas - 1))}


# ------------------------------------------------------------------ accuracy


def difference(a: DataFrame, b: DataFrame) -> int:
    """Rows that one result has and the other has not, with their multiplicity."""
    b = b.select(*a.columns)
    return a.exceptAll(b).count() + b.exceptAll(a).count()


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    return difference(a, b) == 0
