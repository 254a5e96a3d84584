"""Metadata of indexes: a log of operations for each, and the states they lead through."""
