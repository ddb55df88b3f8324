"""Operators on collections of traces: ingestion, layouts, matching, views, baselines."""
