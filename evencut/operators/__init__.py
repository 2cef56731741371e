"""Splitter search, assignment, layout, and the operators built on splitters."""
