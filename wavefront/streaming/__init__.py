"""Streaming forms: edges from events, windowed degrees, transitions, interval joins, incremental levels."""

from .edges import degree_window, dropped_rows, edge_stream, enrich, event_source, follow_ups, refresh_levels, transitions

__all__ = ["degree_window", "dropped_rows", "edge_stream", "enrich", "event_source", "follow_ups", "refresh_levels", "transitions"]
