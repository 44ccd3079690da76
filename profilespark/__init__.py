"""Predicted nearest-neighbour profiles of time series on Spark."""
