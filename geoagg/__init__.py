"""Approximate aggregation of vectors spread over many devices, on Spark."""
