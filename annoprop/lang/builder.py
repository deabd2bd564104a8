"""Names for building queries in Python."""

from annoprop.lang.ast import Builder, eq, lit, pred, query

__all__ = ["Builder", "eq", "lit", "pred", "query"]
