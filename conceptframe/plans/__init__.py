"""Logical building blocks: relation algebra, effective edges, closures, components."""
