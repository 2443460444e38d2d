"""All queries of the library by name, with their SQL."""

from .plans import methods, surface

QUERIES = methods.QUERIES | surface.QUERIES
ORACLES = methods.ORACLES | surface.ORACLES
