"""Versions and events that arrive over time."""
