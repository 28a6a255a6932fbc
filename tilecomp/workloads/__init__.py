"""Arrays made from the given tables, and the registered queries."""
