"""Scalar pieces: set codes, quotients, user functions."""
