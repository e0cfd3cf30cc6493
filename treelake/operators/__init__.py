"""Operators on node tables: sorting, runs, archives, changes, navigation."""
