"""Statistics, and functions that SQL can call."""
