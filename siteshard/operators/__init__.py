"""Guards, logs, cascades, propagation, checks, baselines and measures."""
