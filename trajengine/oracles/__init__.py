"""The same answers in plain SQL on the raw tables, for comparison. Independent of the engine's own code."""
