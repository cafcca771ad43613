"""Tables, corpora and shared storage."""
