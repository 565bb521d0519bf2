"""Operators on trees: numbering, folding, index tables, value blocks."""
