"""Logical plans of the engine: aggregate batches, view trees and layouts."""

from . import batch, layout, views

__all__ = ["batch", "layout", "views"]
