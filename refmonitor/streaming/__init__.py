"""Sessions over streams of operations."""
