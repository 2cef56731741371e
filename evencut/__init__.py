"""Even partitioning by equality and inequality splitters, for Spark."""

from .model import PairSplitters, SplitterSet
from .operators.assign import partition_id
from .operators.search import optimal_splitters

__all__ = ["PairSplitters", "SplitterSet", "optimal_splitters", "partition_id"]
