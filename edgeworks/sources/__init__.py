"""Graph extraction, generators, readers and writers."""
