"""Experiment workloads and operator queries on the given tables, with their SQL."""
