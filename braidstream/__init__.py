"""Multi-way stream joins on Spark: stores, probe orders, trees of joins, baselines and measures."""
