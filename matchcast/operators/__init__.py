"""Gram tables, extraction operators, exact answers and relational companions."""
