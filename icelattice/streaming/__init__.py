"""Streaming cubes."""
