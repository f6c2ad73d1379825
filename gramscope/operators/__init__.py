"""Relational operators around the methods, each as a query with its SQL."""
