"""Experiment workloads: studies over graphs, layouts and part counts."""
