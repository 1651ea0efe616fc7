"""Structural joins over region-coded trees, on Spark."""
