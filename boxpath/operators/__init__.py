"""Operators on node sets and pairs: axes, orders, records, baselines, measures."""
