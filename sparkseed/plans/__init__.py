"""Counting models of construction, caches and load balance, and measures."""
