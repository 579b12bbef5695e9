"""The engine's methods for users of SQL."""
