"""The experiments: sweeps of parameters with times, counts and agreement."""
