"""Cost measures: times, throughput of a batch of jobs, blocks and rows touched."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark import InheritableThread
from pyspark.sql import DataFrame

from planar.plans.index import SpatialIndex, balance, replication
from planar.plans.prune import meets, prune

__all__ = ["balance", "preprocessing_share", "replication", "scanned", "speed_up", "throughput", "timed", "touched"]


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds to compute every row of a result, written nowhere."""
    began = time.time()
    make().write.format("noop").mode("overwrite").save()
    return time.time() - began


def throughput(jobs: list[Callable[[], DataFrame]], width: int = 20) -> float:
    """Jobs per minute when all are handed in together, `width` at a time.

    Each job has a scheduler pool of its own: in a session with spark.scheduler.mode=FAIR they share the machines, in
    another one they queue.
    """
    waiting, failures = list(enumerate(jobs)), []

    def work() -> None:
        while waiting:
            try:
                number, job = waiting.pop(0)
            except IndexError:
                return
            try:
                df = job()
                df.sparkSession.sparkContext.setLocalProperty("spark.scheduler.pool", f"job-{number}")
                df.write.format("noop").mode("overwrite").save()
            except Exception as e:  # handed to the caller below
                failures.append(e)
                return

    began = time.time()
    threads = [InheritableThread(target=work) for _ in range(min(width, len(jobs)))]
    for t in threads:
        t.start()
    for t in threads:
        t.join()
    if failures:
        raise failures[0]
    return 60 * len(jobs) / (time.time() - began)


def scanned(df: DataFrame) -> dict[str, int]:
    """What the scans of a query really read when it runs: files, partitions, and rows that left the reader."""
    run = df._jdf.queryExecution()
    run.toRdd().count()
    found = {"files": 0, "partitions": 0, "rows": 0}
    todo = [run.executedPlan()]
    while todo:
        node = todo.pop()
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            todo.append(node.executedPlan())
        elif kind.endswith("QueryStageExec"):
            todo.append(node.plan())
        if kind == "FileSourceScanExec":
            metrics = node.metrics()
            for name, key in (("files", "numFiles"), ("partitions", "numPartitions"), ("rows", "numOutputRows")):
                value = metrics.get(key)
                found[name] += value.get().value() if value.isDefined() else 0
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
    return found


def speed_up(baseline: float, other: float) -> float:
    """How many times faster the other is, from two times of the same work."""
    return baseline / max(other, 1e-9)


def preprocessing_share(whole: float, rewriting: float) -> float:
    """Part of a join's time that rewriting the smaller side takes."""
    return min(1.0, rewriting / max(whole, 1e-9))


def touched(index: SpatialIndex, area) -> dict[str, int]:
    """Blocks and rows that a range query reads, of how many."""
    blocks = prune(index, lambda b: meets(b.mbr, area))
    return {"blocks": len(blocks), "of_blocks": len(index.blocks), "rows": sum(b.n_rows for b in blocks), "of_rows": sum(b.n_rows for b in index.blocks)}
