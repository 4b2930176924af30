"""Driver-side controllers and the plans they steer: bounds, merge, baselines, prediction, selection."""
