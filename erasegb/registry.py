"""All registered queries of the boosted-tree engine and their SQL."""

from __future__ import annotations

from erasegb.plans import catalog, experiments, relational, steps

QUERIES: dict = catalog.QUERIES | steps.QUERIES | relational.QUERIES | experiments.QUERIES
ORACLES: dict = catalog.ORACLES | steps.ORACLES | relational.ORACLES
FLAGSHIP = "tree_depth2"
