"""Readers of tables and edge lists, and graphs derived from the tables."""
