"""Column functions: chunking, fingerprints, money."""
