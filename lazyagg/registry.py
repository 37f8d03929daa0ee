"""All queries of the engine and their SQL, gathered from the workload modules."""

from __future__ import annotations

from .workloads import events, images, ladder, models, ops, words

MODULES = (words, images, events, ladder, models, ops)
QUERIES = {k: v for m in MODULES for k, v in m.QUERIES.items()}
ORACLES = {k: v for m in MODULES for k, v in m.ORACLES.items()}
