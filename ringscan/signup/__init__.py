"""Signup change detection."""
