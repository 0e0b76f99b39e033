"""All queries of the reference's methods and of the operators around them, with their DuckDB SQL."""

from __future__ import annotations

from subtoken.plans import comparisons, methods, register, relational, workloads
from subtoken.streaming import queries as streams

MODULES = (methods, comparisons, workloads, relational, streams)
QUERIES = register.QUERIES
ORACLES = register.ORACLES
