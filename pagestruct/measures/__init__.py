"""Accuracy, agreement, relationship and data-set measures."""
