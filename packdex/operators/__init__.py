"""Operators: records, tokens, inversion, layouts, queries, ranking, signatures, blocks, updates, measures."""
