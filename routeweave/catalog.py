"""Keys of the queries and their SQL."""

from __future__ import annotations

from routeweave import oracles
from routeweave.functions import python as _functions  # noqa: F401  adds its operators
from routeweave.measure import keys
from routeweave.operators import relational
from routeweave.sources import files as _files  # noqa: F401  adds its operators
from routeweave.streaming import demand

QUERIES: dict = {**keys.QUERIES, **relational.QUERIES, **demand.QUERIES}
ORACLES: dict = {**{k: v for k, v in oracles.ORACLES.items() if k in QUERIES}, **relational.SQL, **demand.SQL}
