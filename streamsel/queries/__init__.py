"""Queries and their SQL counterparts for the driver contract."""
