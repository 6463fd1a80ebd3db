"""Structured Streaming: the abstraction graph and window operators over event feeds."""
