"""Event tables, and views of the given tables as events."""
