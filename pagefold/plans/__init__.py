"""Whole checkpoints, experiment workloads, cost model and the query catalogue."""
