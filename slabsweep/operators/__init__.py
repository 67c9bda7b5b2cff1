"""Counting, sweeping, splitting and reporting operators."""
