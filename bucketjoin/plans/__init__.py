"""Partition bases, cost and throughput models."""
