"""Sorting and merging of very large unordered files as shallow networks of size-bounded processes, on Spark."""
