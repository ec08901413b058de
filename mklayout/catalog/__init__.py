"""The engine's queries: every method, variant, baseline, measure and workload under a name, with DuckDB SQL where that can say the same."""

from . import baseline_queries, checks, graph_queries, index_queries, join_queries, layout_queries, measure_queries, search_queries, split_queries, stream_queries, surrounding, update_queries, workloads
from .registry import oracle_sql, queries
from .split_queries import flagship

__all__ = ["baseline_queries", "checks", "flagship", "graph_queries", "index_queries", "join_queries", "layout_queries", "measure_queries", "oracle_sql", "queries", "search_queries", "split_queries", "stream_queries", "surrounding", "update_queries", "workloads"]
