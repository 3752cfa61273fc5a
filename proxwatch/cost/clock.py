"""CPU time beside wall-clock time, and bytes that Spark read and wrote."""

from __future__ import annotations

import os
import time
from dataclasses import dataclass, field

from pyspark.sql import SparkSession


def _tree(root: int) -> list[int]:
    """A process and all that descend from it, from /proc."""
    kids: dict[int, list[int]] = {}
    for name in os.listdir("/proc"):
        if name.isdigit():
            try:
                with open(f"/proc/{name}/stat") as f:
                    kids.setdefault(int(f.read().rpartition(")")[2].split()[1]), []).append(int(name))
            except OSError:
                continue
    out, todo = [], [root]
    while todo:
        out.append(todo.pop())
        todo += kids.get(out[-1], [])
    return out


def process_cpu() -> float:
    """CPU seconds so far of this process and all below it (the JVM and Python workers of a local session), those that ended included."""
    total = 0
    for pid in _tree(os.getpid()):
        try:
            with open(f"/proc/{pid}/stat") as f:
                total += sum(map(int, f.read().rpartition(")")[2].split()[11:15]))
        except OSError:
            continue
    return total / os.sysconf("SC_CLK_TCK")


def _stages(spark: SparkSession) -> dict[tuple[int, int], tuple[int, ...]]:
    """(stage, attempt) -> nanoseconds of executor CPU, bytes read and written, shuffle bytes read and written."""
    store = spark.sparkContext._jsc.sc().statusStore()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    found = {}
    stages = store.stageList(None, *(getattr(store, f"stageList$default${n}")() for n in range(2, 6)))
    for i in range(stages.size()):
        s = stages.apply(i)
        found[s.stageId(), s.attemptId()] = (s.executorCpuTime(), s.inputBytes(), s.outputBytes(), s.shuffleReadBytes(), s.shuffleWriteBytes())
    return found


@dataclass
class Meter:
    """Seconds, CPU seconds, and Spark's own bytes of what runs inside ``with``.

    cpu: on a local session the whole process tree; task_cpu: the executors' task threads on any cluster, without
    Python workers. read, written and shuffled come from Spark's stage metrics: the physical counterpart of page counts.
    """

    spark: SparkSession
    seconds: float = 0.0
    cpu: float = 0.0
    task_cpu: float = 0.0
    read: int = 0
    written: int = 0
    shuffled: int = 0
    _before: dict = field(default_factory=dict, repr=False)

    def __enter__(self) -> Meter:
        self._before, self._cpu, self._at = _stages(self.spark), process_cpu(), time.perf_counter()
        return self

    def __exit__(self, *failed) -> None:
        self.seconds, self.cpu = time.perf_counter() - self._at, process_cpu() - self._cpu
        for key, now in _stages(self.spark).items():
            was = self._before.get(key, (0, 0, 0, 0, 0))
            cpu, read, written, _, shuffled = (a - b for a, b in zip(now, was))
            self.task_cpu += cpu / 1e9
            self.read += read
            self.written += written
            self.shuffled += shuffled
