"""All queries by name, and their SQL."""

from setlens.plans import general_queries, graph_queries, index_queries, measure_queries
from setlens.streaming import streams

QUERIES: dict = {}
ORACLES: dict = {}
for _part in (graph_queries, index_queries, measure_queries, general_queries, streams):
    QUERIES |= _part.QUERIES
    ORACLES |= _part.ORACLES
