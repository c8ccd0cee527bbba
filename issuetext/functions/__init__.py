"""Column functions and SQL entry points."""
