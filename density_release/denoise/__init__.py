"""Covariance-aware self-supervised denoiser."""
