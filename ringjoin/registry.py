"""All queries of the window-join engine and of the operators around it, with their DuckDB twins."""

from ringjoin import analysis, workloads
from ringjoin.operators import surface
from ringjoin.streaming import queries as streams

PARTS = (workloads, surface, streams, analysis)
QUERIES: dict = {name: q for part in PARTS for name, q in part.QUERIES.items()}
ORACLES: dict[str, str] = {name: sql for part in PARTS for name, sql in part.ORACLES.items()}
