"""Partition, algorithm and allocation plans."""
