"""Kernels on single patterns and graphs: normal forms, keys, statistics, SQL functions."""
