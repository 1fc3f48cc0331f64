"""Baselines, applications and relational operators around traversal."""
