"""All queries of the library and their SQL."""

from __future__ import annotations

from graphsel.catalog import ORACLES, QUERIES, estimates, layers, relational, streams  # noqa: F401
from graphsel.catalog.estimates import flagship  # noqa: F401
