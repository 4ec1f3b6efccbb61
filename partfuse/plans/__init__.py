"""The planner: counts atoms once and picks dense, distributed or sampled; explain() tells why."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import functions as F

from ..model import LabelTable

DENSE_CAP = 4000


@dataclass(frozen=True)
class FusionPlan:
    n_atoms: int
    n_sources: int
    strategy: str
    reason: str

    def explain(self) -> str:
        return f"{self.strategy}: {self.n_atoms} atoms of {self.n_sources} sources; {self.reason}"


def choose(labels: LabelTable, cap: int = DENSE_CAP, has_distributed: bool = True) -> FusionPlan:
    """Counts atoms only as far as the cap needs (one aggregate, one number to the driver)."""
    n = labels.df.select(*labels.sources).distinct().limit(cap + 1).agg(F.count("*")).first()[0]
    m = len(labels.sources)
    if n <= cap:
        return FusionPlan(n, m, "dense", f"all pairs of atoms fit one task (cap {cap})")
    if has_distributed:
        return FusionPlan(n, m, "distributed", f"more than {cap} atoms; rounds over label histograms")
    return FusionPlan(n, m, "sampled", f"more than {cap} atoms and no distributed form; sample, then assign")
