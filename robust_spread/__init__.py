"""Robust spread: bounded-error median absolute deviation on Spark."""
