"""Spark-native analytics engine for spatiotemporal trajectories."""
