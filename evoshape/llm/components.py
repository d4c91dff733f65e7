"""Connected components of link tables; the engine's own operator."""

from evoshape.operators.graph import components

__all__ = ["components"]
