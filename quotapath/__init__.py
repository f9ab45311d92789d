"""Exact shortest paths on weighted graphs as DataFrame programs, with their measures and workloads."""

from .graph import WeightedGraph

__all__ = ["WeightedGraph"]
