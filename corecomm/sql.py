"""SQL surface: the canonical frames as temporary views, for ``spark.sql``."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from corecomm.operators.membership import assign
from corecomm.plans.plsa import Model
from corecomm.workloads import Workload


def register(spark: SparkSession, workload: Workload | None = None, model: Model | None = None, prefix: str = "") -> list[str]:
    """Create views for what is given (edges, core, assoc, network, truth; theta, phi, psi, assignment) and return their names."""
    frames: dict[str, DataFrame | None] = {}
    if workload:
        frames |= {name: getattr(workload, name) for name in ("edges", "core", "assoc", "network", "truth")}
    if model:
        frames |= {"theta": model.theta, "phi": model.phi, "psi": model.psi, "assignment": assign(model.psi, model.t)}
    made = []
    for name, df in frames.items():
        if df is not None:
            df.createOrReplaceTempView(prefix + name)
            made.append(prefix + name)
    return made
