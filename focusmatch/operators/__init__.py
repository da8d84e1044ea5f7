"""Operators on ontologies, scores and alignments."""
