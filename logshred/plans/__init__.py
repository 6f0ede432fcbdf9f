"""Queries: predicates on fragments, keywords on patterns, pruning by specifications, aggregation."""
