"""Scans of the given tables, trace sets made of them, generated walks, and other formats."""
