"""Readers, writers, base relations and the Zipf generator."""
