"""Experiment workloads and parameter tuning, composed of operators."""
