"""Connected components, as the rest of the library has them."""

from logbench.operators.components import connected

__all__ = ["connected"]
