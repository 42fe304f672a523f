"""Plan builders: sketches, estimates, baselines, placement."""
