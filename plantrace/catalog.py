"""Registry of the engine's own queries and their SQL."""

from plantrace.workloads import encoded, searches, star, worked
from plantrace.workloads import study as _study  # noqa: F401  adds its queries to those of encoded

QUERIES: dict = encoded.QUERIES | star.QUERIES | searches.QUERIES | worked.QUERIES
ORACLES: dict = encoded.ORACLES | star.ORACLES | searches.ORACLES | worked.ORACLES
