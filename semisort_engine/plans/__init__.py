"""Sampling and placement plans."""
