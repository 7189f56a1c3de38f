"""Inclusion-constraint monitor for Spark DataFrames, with a corpus-preparation subpackage beside it."""
