"""Results of link analysis, and jump vectors."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..iterate import RunReport


@dataclass
class RankResult:
    """scores: (id, score) or (id, authority, hub) over real nodes; beta: share of the mass on real nodes (chains)."""

    scores: DataFrame
    report: RunReport

    @property
    def beta(self) -> float:
        return self.report.beta

    @property
    def bits_lost(self) -> float:
        return -math.log2(self.report.beta) if self.report.beta > 0 else math.inf


def jump_vector(ids: DataFrame, jump: DataFrame | None) -> DataFrame:
    """(id, j): uniform, or ``jump`` (id, x) scaled to sum 1; absent nodes get 0."""
    if jump is None:
        return ids.withColumn("j", F.lit(1.0) / F.lit(float(max(ids.count(), 1))))
    total = float(jump.join(ids, "id", "left_semi").agg(F.sum("x")).first()[0] or 0.0)
    if total <= 0 or jump.filter("x < 0").limit(1).count():
        raise ValueError("a jump vector needs non-negative entries with a positive sum on the graph's nodes")
    return ids.join(jump.select("id", "x"), "id", "left").select("id", (F.coalesce("x", F.lit(0.0)) / total).alias("j"))
