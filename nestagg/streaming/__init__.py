"""Moments over streams: sums are kept up to date under inserts."""

from . import moments

__all__ = ["moments"]
