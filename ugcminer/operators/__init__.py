"""Methods, baselines, queueing and measures."""
