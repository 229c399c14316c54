"""Registry of the engine's queries and their SQL twins."""

from __future__ import annotations

from minweave.queries import baselines, experiments, relational, scenarios, sketches

MODULES = [sketches, experiments, baselines, scenarios, relational]
QUERIES = {k: v for m in MODULES for k, v in m.QUERIES.items()}
ORACLES = {k: v for m in MODULES for k, v in m.ORACLES.items()}
