"""Experiment workloads and the registry of queries."""
