"""Association, index, search, baselines and measures."""
