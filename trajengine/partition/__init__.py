"""Partitioning methods. Each gives rows of units with a part_id."""
