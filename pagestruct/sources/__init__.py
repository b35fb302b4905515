"""Readers and writers of pages and results."""
