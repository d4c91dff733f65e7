"""Sensors, fields and readings."""
