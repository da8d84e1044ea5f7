"""Matching of a small ontology to a very large one, written for Spark."""
