"""Temporal relations and their operators."""

from .stream import TStream

__all__ = ["TStream"]
