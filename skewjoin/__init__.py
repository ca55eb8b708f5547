"""Outer joins for heavily repeated keys, written for Spark's DataFrame engine."""
