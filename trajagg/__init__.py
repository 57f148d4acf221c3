"""Approximate aggregates over trajectories by sampling the leaves of a spatio-temporal index."""
