"""Join executors: the probe join, trees of joins, local joins, baselines and the operators around them."""
