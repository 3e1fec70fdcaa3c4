"""Skylines over windows of a stream, and their upkeep as whole objects arrive."""
