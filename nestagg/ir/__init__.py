"""The language: dictionaries, sums, records, look-ups and bounded loops."""

from .nodes import Expr, Program
from .parser import parse, parse_program
from .printer import to_latex, to_text

__all__ = ["Expr", "Program", "parse", "parse_program", "to_latex", "to_text"]
