"""Capacity-aware subgraph matching on Spark: networks whose topology is stable and whose labels change."""
