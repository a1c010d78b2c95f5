"""Connected components of a graph given as an edge table."""

from ..plans.components import components

__all__ = ["components"]
