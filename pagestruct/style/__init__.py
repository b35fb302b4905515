"""Computed styles without a browser."""
