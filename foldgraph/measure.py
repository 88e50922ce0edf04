"""Times, utilisation and sizes of a run, read from Spark's own records of its stages."""

from __future__ import annotations

import time
from collections.abc import Callable
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from .catalog import Graph
from .operators.adjacency import cluster
from .sources.tables import to_json_rows


@dataclass
class Stages:
    """Sums over the stages of a block; ``wall`` is filled when the block ends."""

    wall: float = 0.0
    cpu_s: float = 0.0
    run_s: float = 0.0
    input_mb: float = 0.0
    shuffle_write_mb: float = 0.0
    shuffle_read_mb: float = 0.0
    spill_mb: float = 0.0
    peak_task_mb: float = 0.0
    stages: list[tuple[str, float]] = field(default_factory=list)

    def utilisation(self, cores: int) -> float:
        """Busy share of the cores, in percent."""
        return 100 * self.cpu_s / max(self.wall * cores, 1e-9)

    def transfer_share(self) -> float:
        """Share of moved bytes (scan and shuffle) that came from storage: the cost of data that is not resident."""
        return self.input_mb / max(self.input_mb + self.shuffle_read_mb, 1e-9)


@contextmanager
def watched(spark: SparkSession):
    """Gives the ``Stages`` of all jobs inside the block."""
    store = spark.sparkContext._jsc.sc().statusStore()
    empty = spark.sparkContext._jvm.java.util.ArrayList()

    def listed():
        found = store.stageList(empty, False, False, getattr(store, "stageList$default$4")(), empty)
        return [found.apply(i) for i in range(found.size())]

    before, out = {s.stageId() for s in listed()}, Stages()
    began = time.perf_counter()
    yield out
    out.wall = time.perf_counter() - began
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    for s in listed():
        if s.stageId() not in before:
            out.cpu_s += s.executorCpuTime() / 1e9
            out.run_s += s.executorRunTime() / 1e3
            out.input_mb += s.inputBytes() / 1e6
            out.shuffle_write_mb += s.shuffleWriteBytes() / 1e6
            out.shuffle_read_mb += s.shuffleReadBytes() / 1e6
            out.spill_mb += s.diskBytesSpilled() / 1e6
            out.peak_task_mb = max(out.peak_task_mb, s.peakExecutionMemory() / 1e6 / max(1, s.numTasks()))
            out.stages.append((s.name(), s.executorRunTime() / 1e3))


def time_query(run: Callable[[], DataFrame], runs: int = 10, warm: int = 1, most_rows: int = 100_000) -> float:
    """Mean seconds from submission until the answer is JSON in memory, after a warm-up.

    An answer of more than ``most_rows`` rows goes to a sink that keeps nothing.
    """
    fits = run().limit(most_rows + 1).count() <= most_rows
    took = []
    for i in range(warm + runs):
        began = time.perf_counter()
        answer = to_json_rows(run())
        if fits:
            answer.collect()
        else:
            answer.write.format("noop").mode("overwrite").save()
        if i >= warm:
            took.append(time.perf_counter() - began)
    return sum(took) / len(took)


def speedup(slow: float, fast: float) -> float:
    return slow / fast


def preparation(spark: SparkSession, sf_dir: str, label: str = "KNOWS") -> dict[str, float]:
    """Seconds to read the tables of an edge type, to hold it, and to build its clusters."""
    g, out = Graph(spark, sf_dir), {}

    def lap(name: str, action: Callable[[], object]) -> None:
        began = time.perf_counter()
        action()
        out[name] = round(time.perf_counter() - began, 3)

    lap("load", lambda: [g.table(t).write.format("noop").mode("overwrite").save() for t in ("lineitem", "orders")])
    held = g.edges(label).persist()
    lap("hold", held.count)
    lap("cluster", lambda: cluster(held).write.format("noop").mode("overwrite").save())
    held.unpersist()
    return out


def residency(spark: SparkSession, sf_dir: str, run: Callable[[Graph], DataFrame], labels: tuple[str, ...]) -> dict[str, float]:
    """Seconds of one query with its edges held in memory, and with them read and derived when it runs."""
    out = {}
    for mode in ("on_demand", "resident"):
        g = Graph(spark, sf_dir)
        if mode == "resident":
            for label in labels:
                g.edges(label).persist().count()
        began = time.perf_counter()
        run(g).write.format("noop").mode("overwrite").save()
        out[mode] = round(time.perf_counter() - began, 3)
        for label in labels if mode == "resident" else ():
            g.edges(label).unpersist()
    return out
