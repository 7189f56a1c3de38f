"""Durable states."""
