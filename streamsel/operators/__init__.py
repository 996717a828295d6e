"""Linear algebra, sketches, regressions, baselines and measures."""
