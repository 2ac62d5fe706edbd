"""Relations and feature queries: where data enters the engine."""

from .catalog import Catalog, FeatureQuery, Node, read_table, write_trie

__all__ = ["Catalog", "FeatureQuery", "Node", "read_table", "write_trie"]
