"""Temporal joins over streams."""
