"""Cost ledger of a clustering run: seconds, scans of the points, candidates, bytes.

Scans and bytes are measured: they are read from Spark's status store when the run is done,
of the jobs that carry the run's tag, so that runs in other threads don't count.
"""

from __future__ import annotations

import time
import uuid
from contextlib import contextmanager
from dataclasses import dataclass, field


@dataclass
class Ledger:
    seconds: dict[str, float] = field(default_factory=dict)
    passes: int = 0
    io: dict[str, int] = field(default_factory=dict)
    after: int = -1
    tag: str = ""
    candidates: int = 0
    proven: int = 0
    levels: int = 0
    rounds: int = 0
    iterations: int = 0

    @contextmanager
    def step(self, name: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began

    @classmethod
    def begin(cls, spark) -> Ledger:
        made = cls(after=last_stage(spark), tag=f"ledger-{uuid.uuid4().hex}")
        spark.sparkContext.addJobTag(made.tag)
        return made

    def end(self, spark, n: int) -> None:
        """Measures the run: a scan is a stage that read as many file rows as there are
        points (points that aren't files can't be counted)."""
        if self.tag:
            spark.sparkContext.removeJobTag(self.tag)
        self.io = io_bytes(spark, self.after, n, self.tag)
        self.passes = self.io["scans"]

    def add(self, part: Ledger) -> None:
        """Counts the costs of an earlier part of the run too."""
        for k, v in part.seconds.items():
            self.seconds[k] = self.seconds.get(k, 0.0) + v
        self.io = {k: self.io.get(k, 0) + part.io.get(k, 0) for k in self.io | part.io}
        self.passes += part.passes
        for k in ("candidates", "proven", "levels", "rounds", "iterations"):
            setattr(self, k, getattr(self, k) + getattr(part, k))

    def published_passes(self, pipeline: str) -> int:
        """Passes of the published job structure for the same proving rounds and iterations."""
        p, t = self.rounds, self.iterations
        return {"core_only": 4 + p, "original": 8 + p + 2 * t, "full_naive": 9 + p + 2 * t, "full_ball": 12 + p + 2 * t}[pipeline]


def last_stage(spark) -> int:
    """The highest stage number that Spark has reported so far."""
    found = _stages(spark)
    return found.apply(0).stageId() if found.size() else -1


def _stages(spark):
    """Spark's records of stages, the latest first."""
    sc, gateway = spark.sparkContext._jsc.sc(), spark.sparkContext._gateway
    sc.listenerBus().waitUntilEmpty(30_000)
    none = gateway.jvm.java.util.ArrayList()
    return sc.statusStore().stageList(none, False, False, gateway.new_array(gateway.jvm.double, 0), none)


def io_bytes(spark, after: int = -1, n: int = 1, tag: str = "") -> dict[str, int]:
    """Of all stages after number ``after`` (of jobs with ``tag``, if given): bytes read, shuffled and spilled, and
    ``scans``, the stages that read ``n`` rows of files or more."""
    out = {"input_bytes": 0, "shuffle_read_bytes": 0, "shuffle_write_bytes": 0, "spill_bytes": 0, "scans": 0}
    stages, own = _stages(spark), None
    if tag:
        tracker = spark.sparkContext._jsc.sc().statusTracker()
        jobs = (tracker.getJobInfo(k) for k in tracker.getJobIdsForTag(tag))
        own = {k for j in jobs if j.isDefined() for k in j.get().stageIds()}
    for i in range(stages.size()):
        s = stages.apply(i)
        if s.stageId() <= after:
            break
        if own is not None and s.stageId() not in own:
            continue
        out["scans"] += int(0 < n <= s.inputRecords())
        out["input_bytes"] += s.inputBytes()
        out["shuffle_read_bytes"] += s.shuffleReadBytes()
        out["shuffle_write_bytes"] += s.shuffleWriteBytes()
        out["spill_bytes"] += s.diskBytesSpilled()
    return out


def scaling_exponent(sizes: list[int], seconds: list[float]) -> float:
    """Slope of log time over log size."""
    import numpy as np

    return float(np.polyfit(np.log(sizes), np.log(seconds), 1)[0])
