"""Micro-batch semisorts and windowed counts of keys."""
