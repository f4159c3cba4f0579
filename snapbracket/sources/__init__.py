"""Series on the given tables."""

from snapbracket.sources.tables import SERIES, load, series

__all__ = ["SERIES", "load", "series"]
