"""Key sets from the given tables, and the store of sorted runs."""
