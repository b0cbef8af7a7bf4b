"""Older ways to split or merge, for comparison."""
