"""Which way to search: decided from sizes and a sample, before anything is read in full."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..functions.measures import intrinsic_dim
from ..functions.metrics import Metric
from ..operators.tree import LOCAL_OBJECTS

#: Above this intrinsic dimension no exact index excludes much; a scan with broadcast queries reads everything once.
SCAN_DIM = 40.0


def choose(objs: DataFrame, metric: Metric, n: int | None = None) -> str:
    """'scan', 'tree' (index broadcast) or 'rings' (index joined)."""
    row = intrinsic_dim(objs, metric).first()
    if row is not None and row["dim"] is not None and row["dim"] > SCAN_DIM:
        return "scan"
    n = objs.count() if n is None else n
    return "tree" if n <= LOCAL_OBJECTS else "rings"
