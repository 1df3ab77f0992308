"""Query model, statistics, cost model, probe orders, trees, topology and the query catalogue."""
