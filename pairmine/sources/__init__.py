"""Tables, pair builders, encoding, synthetic data, readers and writers."""
