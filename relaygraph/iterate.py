"""Loop runner: one materialising job a step."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import discard, materialize_with, partitions


@dataclass
class RunReport:
    """touched: edges and nodes read by a step; converged: whether the last step met the tolerance."""

    method: str
    iterations: int = 0
    seconds: float = 0.0
    deltas: list[float] = field(default_factory=list)
    beta: float = 1.0
    syncs_per_iter: int = 1
    touched: int = 0
    converged: bool = False

    @property
    def sec_per_iter(self) -> float:
        return self.seconds / max(self.iterations, 1)


def run(state: DataFrame, step: Callable[[DataFrame, dict], DataFrame], sums: dict, tol: float, max_iter: int, method: str, buckets: int | None = None) -> tuple[DataFrame, RunReport]:
    """Repeat ``step(state, totals)`` until the summed ``delta`` is at most ``tol``, or ``max_iter`` steps.

    ``sums`` names totals as column expressions over the state.  A step's state needs a column ``delta``.  Each step is
    one job: it writes the new state, which cuts the lineage, and observes the totals on the way.  With ``buckets`` the
    states are bucketed by id like the edges that they meet, so that a step shuffles partial sums only.
    """
    report, spark = RunReport(method), state.sparkSession
    ask = {k: F.sum(e) for k, e in sums.items()}
    bucket = ("id", buckets) if buckets else None
    with partitions(spark, buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))):
        start = state.repartition(buckets, "id") if buckets else state
        state, totals = materialize_with(start, "state", bucket, delta=F.sum("delta"), **ask)
        began = time.time()
        for i in range(1, max_iter + 1):
            new, totals = materialize_with(step(state, totals), "state", bucket, delta=F.sum("delta"), **ask)
            report.iterations, old, state = i, state, new
            report.deltas.append(float(totals["delta"] or 0.0))
            discard(old)
            if report.deltas[-1] <= tol:
                report.converged = True
                break
        report.seconds = time.time() - began
    return state, report


class NotConverged(RuntimeError):
    """An iteration ended at its limit before it met its tolerance."""


def settled(result):
    """The result, or an error where its iteration did not converge; has ``report`` or is a report."""
    report = getattr(result, "report", result)
    if not report.converged:
        raise NotConverged(f"{report.method}: change {report.deltas[-1] if report.deltas else None} after {report.iterations} steps")
    return result
