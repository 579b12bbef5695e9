"""Cost measures."""
