"""Gaussian mixtures by expectation-maximisation as DataFrame and SQL plans."""
