"""Aggregate functions along trails."""
