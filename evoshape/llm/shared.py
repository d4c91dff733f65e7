"""The folder that driver and executors share; the engine's own helpers."""

from evoshape.storage import discard, settle, shared_folder

__all__ = ["discard", "settle", "shared_folder"]
