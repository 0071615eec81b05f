"""Streams of new observations."""
