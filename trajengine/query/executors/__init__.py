"""One executor for each class of queries."""
