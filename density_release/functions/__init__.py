"""Scalar functions: privacy calibration, keyed noise, tail probabilities, SQL registration."""
