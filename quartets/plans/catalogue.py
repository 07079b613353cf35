"""Imports every module that registers queries."""

from quartets.plans import brand, measures, molecules, points, published, relations, streams, surround  # noqa: F401
