"""Exact Hamming-ball search over fixed-length sketches, as Spark plans."""
