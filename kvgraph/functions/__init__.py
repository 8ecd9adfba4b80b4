"""Graph functions as plans, and their baselines."""
