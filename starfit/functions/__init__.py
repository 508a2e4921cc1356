"""Losses, encoders, vectors and functions for SQL."""
