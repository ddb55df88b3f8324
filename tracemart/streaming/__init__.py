"""Traces from streams."""
