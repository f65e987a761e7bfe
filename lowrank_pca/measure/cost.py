"""Closed-form costs, driver memory, job times, and ratios of measured runs."""

from __future__ import annotations

import os
import threading

METHODS = ("covariance", "bidiagonal_svd", "lanczos_svd", "randomized_svd", "lean_em")


def cost_model(method: str, N: float, D: float, d: float, z: float | None = None) -> dict[str, float]:
    """Operations and worst-case numbers moved, without constants. z: non-zeros a row (Lanczos, sparse EM)."""
    z = D if z is None else z
    return {
        "covariance": {"time": N * D * min(N, D), "moved": D * D},
        "bidiagonal_svd": {"time": N * D * D + D**3, "moved": max((N + D) * d, D * D)},
        "lanczos_svd": {"time": N * z * z, "moved": D * d},
        "randomized_svd": {"time": N * D * d, "moved": max(N * d, d * d)},
        "lean_em": {"time": N * D * d, "moved": D * d},
    }[method]


def speedup(times: dict[int, float]) -> dict[int, float]:
    """Time on the fewest cores over the time on each number of cores."""
    base = times[min(times)]
    return {n: base / t for n, t in times.items()}


def ratio(a: float, b: float) -> float:
    """Ablation ratio, reduction factor or growth factor: a over b."""
    return a / b if b else float("inf")


def shuffled(spark) -> int:
    """Bytes that the stages of this application have written to shuffles so far."""
    gateway = spark.sparkContext._gateway
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
    return sum(stages.apply(i).shuffleWriteBytes() for i in range(stages.size()))


class DriverMemoryProbe:
    """Largest resident memory, in MB, of this process and its JVM, read every ``interval`` seconds."""

    def __init__(self, interval: float = 5.0):
        self.interval, self.peak_mb = interval, 0.0

    def _read(self) -> float:
        own, total = os.getpid(), 0
        for pid in (own, *self._children(own)):
            try:
                with open(f"/proc/{pid}/status") as f:
                    total += next((int(x.split()[1]) for x in f if x.startswith("VmRSS")), 0)
            except OSError:
                pass
        return total / 1024

    def _children(self, pid: int) -> list[int]:
        try:
            with open(f"/proc/{pid}/task/{pid}/children") as f:
                return [int(x) for x in f.read().split()]
        except OSError:
            return []

    def __enter__(self):
        self._stop = threading.Event()

        def watch():
            while True:
                self.peak_mb = max(self.peak_mb, self._read())
                if self._stop.wait(self.interval):
                    return

        self._thread = threading.Thread(target=watch, daemon=True)
        self._thread.start()
        return self

    def __exit__(self, *_):
        self._stop.set()
        self._thread.join()
        self.peak_mb = max(self.peak_mb, self._read())
