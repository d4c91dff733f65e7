"""Planar kernels and their SQL forms."""
