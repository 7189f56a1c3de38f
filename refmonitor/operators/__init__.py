"""Relational operators around the monitor."""
