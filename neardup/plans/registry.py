"""All queries of the library and their SQL."""

from __future__ import annotations

from neardup.plans import experiments, methods, relational
from neardup.plans.methods import flagship  # noqa: F401
from neardup.streaming import stream

PARTS = (methods, experiments, relational, stream)
QUERIES = {k: f for part in PARTS for k, f in part.QUERIES.items()}
ORACLES = {k: q for part in PARTS for k, q in part.ORACLES.items()}
