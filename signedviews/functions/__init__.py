"""Column and frame functions: signed bags, fingerprints, correctness and cost measures."""
