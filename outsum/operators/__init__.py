"""The summary methods, the baselines, the measures and the summary object."""
