"""Collective anomaly scanning over several spatio-temporal sources, and training-data operators, on Spark."""
