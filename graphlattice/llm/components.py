"""Connected components, shared with the rest of the package."""

from graphlattice.components import connected_components

__all__ = ["connected_components"]
