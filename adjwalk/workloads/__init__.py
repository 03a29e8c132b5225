"""Registered queries: the methods, measures and experiments on the given tables."""
