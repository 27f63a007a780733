"""Experiment workloads and operator queries over the given tables."""
