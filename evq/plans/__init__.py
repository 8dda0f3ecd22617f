"""Discovery plans: design points, baselines and experiments."""
