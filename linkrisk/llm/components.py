"""Connected components of links, from the core library."""

from linkrisk.operators.components import connected_components

__all__ = ["connected_components"]
