"""Shares, cuboids, percentage cubes, pruning, exploring and measures."""
