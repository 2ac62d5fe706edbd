"""The optimisation layers, each a rewrite that can be run and tested alone."""

from . import aggregates, highlevel, pipeline, specialize, trie

__all__ = ["aggregates", "highlevel", "pipeline", "specialize", "trie"]
