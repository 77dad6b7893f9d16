"""Keeping gram tables and match counts current over streams."""
