"""Every query of the library with its SQL twin."""
from runwise import catalog_methods, catalog_operators

QUERIES = {**catalog_methods.QUERIES, **catalog_operators.QUERIES}
ORACLES = {**catalog_methods.ORACLES, **catalog_operators.ORACLES}
