"""Gram functions: declarative, Arrow kernels, SQL functions."""
