"""Column-level building blocks: arrival order, window algebra, text and vector functions."""
