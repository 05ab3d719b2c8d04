"""Noisy counts and matches over unbounded input."""
