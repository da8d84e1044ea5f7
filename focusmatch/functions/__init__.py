"""Column expressions: similarities, decay, measures."""
