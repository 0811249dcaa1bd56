"""Schemas of streams."""
