"""Explaining missing query answers by query refinement, on Spark."""
