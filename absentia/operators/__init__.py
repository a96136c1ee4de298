"""Retrieval, statistics and relational operators over objects."""
