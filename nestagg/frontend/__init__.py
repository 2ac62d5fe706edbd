"""Translations of SQL and of linear algebra into the language."""

from . import la, sql

__all__ = ["la", "sql"]
