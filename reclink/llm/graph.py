"""Connected components of links between classes."""

from reclink.operators.graph import components

__all__ = ["components"]
