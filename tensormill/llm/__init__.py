"""Operators of a training-data pipeline. Nothing else in tensormill imports this package."""
