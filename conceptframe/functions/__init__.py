"""Column helpers and session services."""
