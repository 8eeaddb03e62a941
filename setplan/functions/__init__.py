"""SQL functions and measures."""
