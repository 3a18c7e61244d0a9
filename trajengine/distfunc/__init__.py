"""Functions split into a worker, a combiner and a final step."""
