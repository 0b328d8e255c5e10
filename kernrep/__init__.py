"""Kernel-preserving representations of time series on Spark."""
