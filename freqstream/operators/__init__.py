"""Methods, baselines and measures over streams."""
