"""Measures: stage times, scan counters, memory, footprint and ratios."""

from __future__ import annotations

import resource
import time
from contextlib import contextmanager

from pyspark import AccumulatorParam, cloudpickle


class Sums(AccumulatorParam):
    def zero(self, value):
        return {}

    def addInPlace(self, a, b):
        for k, v in b.items():
            a[k] = a.get(k, 0) + v
        return a


class Stages:
    """Seconds by stage: schema, partitioning, parsing, verification, other, total."""

    NAMES = ("schema", "partitioning", "parsing", "verification")

    def __init__(self):
        self.seconds = dict.fromkeys(self.NAMES, 0.0)
        self.began = time.perf_counter()

    @contextmanager
    def __call__(self, name: str):
        t = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] += time.perf_counter() - t

    def report(self) -> dict[str, float]:
        total = time.perf_counter() - self.began
        return self.seconds | {"other": max(0.0, total - sum(self.seconds.values())), "total": total}


def run(fn, repeat: int = 1) -> dict[str, float]:
    """Mean, least and greatest seconds of some runs."""
    took = []
    for _ in range(repeat):
        t = time.perf_counter()
        fn()
        took.append(time.perf_counter() - t)
    return {"mean": sum(took) / repeat, "min": min(took), "max": max(took)}


def peak_mb() -> float:
    """Greatest resident memory of this process since it began, or since reset_peak(); what its parent held before does not count."""
    try:
        with open("/proc/self/status") as f:
            return next(int(x.split()[1]) for x in f if x.startswith("VmHWM")) / 1024
    except (OSError, StopIteration):  # no such file system
        return resource.getrusage(resource.RUSAGE_SELF).ru_maxrss / 1024


def reset_peak() -> None:
    try:
        with open("/proc/self/clear_refs", "w") as f:
            f.write("5")
    except OSError:
        pass


def footprint(*structures) -> int:
    """Bytes of the engine's own structures as they are sent to a worker."""
    return sum(len(cloudpickle.dumps(x)) for x in structures)


def saving(full: float, less: float) -> float:
    """Share of the time saved."""
    return 1 - less / full if full else 0.0


def speedup(slow: float, fast: float) -> float:
    return slow / fast if fast else float("inf")


def selectivity(kept: int, total: int) -> float:
    return kept / total if total else 0.0
