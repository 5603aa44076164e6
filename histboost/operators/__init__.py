"""Trees, growers, boosting, baselines, tuning and the experiments."""
