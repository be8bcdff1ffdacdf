"""The table of registered queries, filled by the modules that define them."""

QUERIES: dict = {}
