"""Frequent-pattern mining on Spark DataFrames.

``mine`` finds all item sets whose support reaches a threshold, or the best K
of them per item; ``patterngrow.sources`` turns tables into transactions.
"""

from .config import MineConfig, MinSup

__all__ = ["MinSup", "MineConfig"]
