"""Named queries over the given tables, and the SQL that must give the same rows."""

from __future__ import annotations

from . import recovery, relational, windowing

QUERIES = {**recovery.QUERIES, **windowing.QUERIES, **relational.QUERIES}
ORACLES = {**recovery.ORACLES, **windowing.ORACLES, **relational.ORACLES}
