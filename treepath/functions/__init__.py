"""Part of treepath."""
