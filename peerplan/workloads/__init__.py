"""The experiments and every method, measure and operator as queries on the given tables."""

from peerplan.workloads import control, experiments, iteration, relational, streams, strategies
from peerplan.workloads.registry import QUERIES, SQL

__all__ = ["QUERIES", "SQL", "control", "experiments", "iteration", "relational", "strategies", "streams"]
