"""Partition counts over streams."""
