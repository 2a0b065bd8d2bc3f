"""All queries of the archive engine with their DuckDB oracles."""

from coldstore.queries import bale_queries, codec_queries, costs, relational_queries, stream_queries, workload_queries

QUERIES: dict = {}
ORACLES: dict = {}
for module in (costs, bale_queries, codec_queries, workload_queries, stream_queries, relational_queries):
    clash = QUERIES.keys() & module.QUERIES.keys()
    if clash:
        raise ValueError(f"queries registered twice: {sorted(clash)}")
    QUERIES |= module.QUERIES
    ORACLES |= module.ORACLES
