"""Whole pipelines and experiment workloads."""
