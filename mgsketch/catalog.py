"""Every registered query of the degree-analytics engine, with its SQL oracle where one exists."""

from __future__ import annotations

from .queries import core, experiments, relational

QUERIES = {**core.QUERIES, **relational.QUERIES, **experiments.QUERIES}
ORACLES = {**core.ORACLES, **relational.ORACLES, **experiments.ORACLES}
