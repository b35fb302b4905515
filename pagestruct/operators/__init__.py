"""Relational operators around the method, each as a named query with its SQL twin."""
