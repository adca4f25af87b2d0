"""Methods and baselines on interaction networks."""
