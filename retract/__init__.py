"""Models that can be told to forget, as signed DataFrame computations."""
