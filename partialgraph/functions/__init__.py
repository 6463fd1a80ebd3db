"""Small helpers and measures."""
