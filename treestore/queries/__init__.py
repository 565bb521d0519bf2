"""Registered queries and the SQL twins of those that SQL can express."""

from __future__ import annotations

from treestore.queries import paths, plain, related, streams, structure

QUERIES = structure.QUERIES | paths.QUERIES | related.QUERIES | plain.QUERIES | streams.QUERIES
ORACLES = structure.ORACLES | paths.ORACLES | related.ORACLES | plain.ORACLES | streams.ORACLES
