"""Workloads of the experiments, re-expressed on the given tables, and the set-up they share."""
