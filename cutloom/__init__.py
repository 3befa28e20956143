"""Partitioned subgraph enumeration and large-corpus operators on Spark."""
