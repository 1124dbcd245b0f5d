"""All queries of the library and their DuckDB twins."""

from __future__ import annotations

from .queries import flows, methods, surround
from .ship import shipped

QUERIES = {name: shipped(query) for name, query in (methods.QUERIES | surround.QUERIES | flows.QUERIES).items()}
ORACLES = {**methods.ORACLES, **surround.ORACLES, **flows.ORACLES}
