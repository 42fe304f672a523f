"""The query catalogue: each key with its Spark query and, where SQL can say it, a DuckDB twin."""

from __future__ import annotations

from dedupcap.catalogue import bound_queries, insight_queries, placement_queries, report_queries, rows_only, sketch_queries, source_queries, stream_queries
from dedupcap.catalogue.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "bound_queries", "insight_queries", "placement_queries", "report_queries", "rows_only", "sketch_queries", "source_queries", "stream_queries"]
