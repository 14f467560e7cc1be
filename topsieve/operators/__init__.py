"""Top-k operators and their baselines."""
