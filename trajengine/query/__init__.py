"""Queries over stored tables: tagging, pruning, planning, execution."""
