"""Similarity joins of bit strings under Hamming distance for Spark."""
