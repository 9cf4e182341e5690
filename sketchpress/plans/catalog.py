"""All queries of the library, but those of the training-data subpackage."""

from __future__ import annotations

from sketchpress.plans import core, flows, lessons, surface, workloads

QUERIES = core.QUERIES
SQL = core.SQL
#: Modules that add to them when they are imported.
PARTS = (core, surface, flows, lessons, workloads)
