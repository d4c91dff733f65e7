"""Continuous detection as structured streams."""
