"""Statistics maintained from event streams."""
