"""All registered queries of the rule engine with their SQL oracles."""

from __future__ import annotations

from tracerules.plans import operator_queries, workloads
from tracerules.plans.trace_queries import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "operator_queries", "workloads"]
