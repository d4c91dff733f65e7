"""Operators on hits, memberships, shapes and co-occurrences."""
