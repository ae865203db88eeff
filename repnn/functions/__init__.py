"""Distances: Column builders, block kernels, SQL functions."""
