"""Comparison extractors that look at one page at a time, and earlier template detectors."""
