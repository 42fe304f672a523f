"""Column functions: fingerprints, chunking, compression, bounds."""
