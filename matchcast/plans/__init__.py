"""Choosing plans by estimated selectivity."""
