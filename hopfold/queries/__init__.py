"""All queries of the engine by name, with their SQL; one module for each family."""

from __future__ import annotations

from hopfold.queries import distribution, layers, relational, selection, streams, udfs, whole, workloads
from hopfold.staging import owned

_FAMILIES = (selection, layers, distribution, relational, udfs, streams, workloads, whole)

QUERIES: dict = {k: owned(v) for m in _FAMILIES for k, v in m.QUERIES.items()}
ORACLES: dict = {k: v for m in _FAMILIES for k, v in m.ORACLES.items()}
