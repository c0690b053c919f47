"""Prefetching the next chunk while one is worked on, and the division of workers between the two.

Prefetch and work are Spark jobs of two scheduler pools, submitted from two driver threads; the share of tasks for copying follows
from the measured times, by chunk where chunks are uneven.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession


def split(total: int, t_copy: int, work_s: float, copy_s: float, rule: str = "balanced") -> int:
    """Workers for copying next time, out of ``total``, after ``t_copy`` of them took ``copy_s`` while the rest worked ``work_s``.

    ratio = work cost over copy cost in worker seconds.  ``published`` gives total / ratio, ``balanced`` total / (1 + ratio),
    which lets both ends finish together; both are rounded down and leave each side a worker.
    """
    cost_work, cost_copy = (total - t_copy) * work_s, t_copy * copy_s
    if cost_copy <= 0:
        return 1
    ratio = cost_work / cost_copy
    share = total / (1 + ratio) if rule == "balanced" else (total / ratio if ratio else total)
    return int(max(1, min(total - 1, share)))


@dataclass
class Controller:
    """Remembers the split, of each chunk or of all."""

    total: int
    per_chunk: bool = True
    rule: str = "balanced"
    shares: dict[int, int] = field(default_factory=dict)
    trace: list[dict] = field(default_factory=list)

    def share(self, chunk: int) -> int:
        return self.shares.get(chunk if self.per_chunk else 0, 1)

    def update(self, chunk: int, work_s: float, copy_s: float) -> int:
        old = self.share(chunk)
        new = split(self.total, old, work_s, copy_s, self.rule)
        self.shares[chunk if self.per_chunk else 0] = new
        self.trace.append({"chunk": chunk, "work_s": work_s, "copy_s": copy_s, "t_copy": old, "t_work": self.total - old, "next": new})
        return new


class Pipeline:
    """Visits chunks in turn; ``fetch(chunk)`` gives a lazy DataFrame, ``work(place, held)`` uses the held copy of ``order[place]``.

    While one chunk is worked on, another driver thread brings the next into executor memory, in a scheduler pool of its own and with
    as many tasks as the controller gives it.  ``order`` may be set anew before every sweep; what was brought for another chunk
    than the one that comes is counted in ``wasted``.
    """

    def __init__(self, spark: SparkSession, fetch: Callable[[int], DataFrame], work: Callable[[int, DataFrame], object] | None, chunks: int, overlap: bool = True, controller: Controller | None = None):
        self.spark, self.fetch, self.work, self.overlap = spark, fetch, work, overlap
        self.order = list(range(chunks))
        self.controller = controller or Controller(max(2, spark.sparkContext.defaultParallelism))
        self.pool = ThreadPoolExecutor(1)
        self.wasted, self.times, self.ahead = 0, [], None

    def _bring(self, chunk: int, tasks: int) -> tuple[DataFrame, float, int]:
        began = time.time()
        self.spark.sparkContext.setLocalProperty("spark.scheduler.pool", "copy")
        held = self.fetch(chunk).coalesce(max(1, tasks)).persist(StorageLevel.MEMORY_AND_DISK)
        held.count()
        return held, time.time() - began, tasks

    def _brought(self, chunk: int) -> tuple[DataFrame, float, int]:
        """The chunk, from what was brought before if it is the same one."""
        if self.ahead is not None:
            (number, future), self.ahead = self.ahead, None
            got = future.result()
            if number == chunk:
                return got
            got[0].unpersist()
            self.wasted += 1
        return self._bring(chunk, self.controller.total)

    def sweep(self, more: bool = True) -> list[object]:
        """One visit of every chunk; after the last the first is brought again if another sweep follows."""
        out, self.times = [], []
        for place, chunk in enumerate(self.order):
            held, copy_s, tasks = self._brought(chunk)
            following = self.order[place + 1] if place + 1 < len(self.order) else (self.order[0] if more else None)
            if self.overlap and following is not None:
                self.ahead = (following, self.pool.submit(self._bring, following, self.controller.share(following)))
            began = time.time()
            self.spark.sparkContext.setLocalProperty("spark.scheduler.pool", "work")
            out.append(self.work(place, held))
            work_s = time.time() - began
            held.unpersist()  # its reads are over: work() returns results, not plans
            self.times.append({"copy_s": copy_s, "work_s": work_s, "t_copy": tasks, "t_work": max(1, self.controller.total - tasks)})
            if self.overlap and following is not None:
                ahead_s = self.ahead[1].result()[1]
                self.controller.update(following, work_s, ahead_s)
        self.spark.sparkContext.setLocalProperty("spark.scheduler.pool", None)
        return out

    def close(self) -> None:
        """Release what was brought in vain."""
        if self.ahead is not None:
            self.ahead[1].result()[0].unpersist()
            self.wasted += 1
            self.ahead = None
        self.pool.shutdown()


__all__ = ["Controller", "Pipeline", "split"]
