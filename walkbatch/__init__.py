"""Batched graph random walks and the operators around them, written for Spark."""
