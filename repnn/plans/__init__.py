"""The index as a whole, and the experiments."""
