"""All queries of the engine."""

from snapdelta.plans import catalog, graph_catalog, more_catalog, pack_catalog, store_catalog

QUERIES, ORACLES = {}, {}
for _part in (catalog, pack_catalog, graph_catalog, store_catalog, more_catalog):
    QUERIES |= _part.QUERIES
    ORACLES |= _part.ORACLES
