"""Simulated and planted logs."""
