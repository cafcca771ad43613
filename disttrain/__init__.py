"""Training of sequence models from a compact distribution over sequences, on Spark."""
