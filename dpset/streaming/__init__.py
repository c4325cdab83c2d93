"""Releases from streams."""
