"""Structural similarity of marked-up documents on Spark."""
