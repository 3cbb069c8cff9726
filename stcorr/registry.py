"""All queries of the engine by name, and the DuckDB SQL that gives the same rows."""

from stcorr.queries import alignment, causality, competitors, correlation, discovery, distillation, operators, streams, surfaces, workloads  # noqa: F401
from stcorr.queries.base import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
