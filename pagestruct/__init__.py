"""Heading-driven recovery of page structure, and the operators around it, on Spark."""
