"""Catalog of relations and the specification of feature-extraction joins.

A relation is a bag: its rows, each with a multiplicity (1 unless a column says
otherwise).  A feature query is a join tree rooted at the fact relation; every
feature belongs to exactly one node, the one nearest the root that has it, so a
join attribute is never multiplied twice.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

MULT = "_mult"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


class Catalog:
    """Named relations with their declared keys and cardinalities."""

    def __init__(self, spark: SparkSession, sf_dir: str | None = None):
        self.spark, self.sf_dir = spark, sf_dir
        self.frames: dict[str, DataFrame] = {}
        self.keys: dict[str, tuple[str, ...]] = {}
        self.sizes: dict[str, int] = {}

    def relation(self, name: str, keys: tuple[str, ...] | None = None) -> DataFrame:
        """A registered relation, else a table of the directory, else a view of the session."""
        if name not in self.frames:
            if self.sf_dir is not None:
                self.frames[name] = read_table(self.spark, self.sf_dir, name)
            else:
                self.frames[name] = self.spark.table(name)
        if keys:
            self.keys[name] = tuple(keys)
        return self.frames[name]

    def from_df(self, name: str, df: DataFrame, keys: tuple[str, ...] | None = None) -> DataFrame:
        self.frames[name] = df
        return self.relation(name, keys)

    def from_view(self, name: str, view: str) -> DataFrame:
        return self.from_df(name, self.spark.table(view))

    def from_dict(self, name: str, entries: dict) -> DataFrame:
        """A relation from {record: multiplicity}; records are dicts or tuples of (field, value)."""
        rows = [{**dict(k), MULT: v} for k, v in entries.items()]
        return self.from_df(name, self.spark.createDataFrame(rows))

    def from_array(self, name: str, array) -> DataFrame:
        """A vector (idx, val) or a matrix (row, col, val) from a NumPy array; zeros are left out of matrices."""
        if array.ndim == 1:
            rows, schema = [(int(i), float(v)) for i, v in enumerate(array)], "idx int, val double"
        else:
            rows, schema = [(int(i), int(j), float(array[i, j])) for i, j in zip(*array.nonzero(), strict=True)], "row long, col int, val double"
        return self.from_df(name, self.spark.createDataFrame(rows, schema))

    def read(self, name: str, fmt: str, path: str, schema: str | None = None, **options) -> DataFrame:
        """CSV, JSON, ORC, text or parquet with an explicit schema."""
        reader = self.spark.read.format(fmt).options(**options)
        return self.from_df(name, (reader.schema(schema) if schema else reader).load(path))

    def is_unique(self, name: str, columns: tuple[str, ...]) -> bool:
        return bool(self.keys.get(name)) and set(self.keys[name]) <= set(columns)

    def size(self, name: str) -> int:
        if name not in self.sizes:
            self.sizes[name] = self.relation(name).count()
        return self.sizes[name]


def collapsed(df: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """The bag as a dictionary: distinct records with their multiplicity; entries of multiplicity 0 go."""
    columns = columns or [c for c in df.columns if c != MULT]
    mult = F.sum(MULT) if MULT in df.columns else F.count(F.lit(1))
    return df.groupBy(*columns).agg(mult.cast("long").alias(MULT)).where(F.col(MULT) != 0)


@dataclass
class Node:
    """One relation of a join tree.

    ``features`` maps a feature this node owns to its SQL expression; ``key`` are
    columns of this node that meet ``parent_key`` of the parent.  ``unique`` says
    that ``key`` occurs once, which makes the node's view a plain projection;
    ``stored_sorted`` that its rows are stored bucketed and sorted by it.
    """

    name: str
    frame: DataFrame
    features: dict[str, str] = field(default_factory=dict)
    key: tuple[str, ...] = ()
    parent_key: tuple[str, ...] = ()
    children: list[Node] = field(default_factory=list)
    unique: bool = False
    mult: str | None = None
    stored_sorted: bool = False

    def walk(self) -> Iterator[Node]:
        yield self
        for c in self.children:
            yield from c.walk()

    def subtree(self) -> set[str]:
        return {f for n in self.walk() for f in n.features}


@dataclass
class FeatureQuery:
    """A join tree with the features to use, in order, and the label."""

    root: Node
    features: tuple[str, ...]
    label: str | None = None

    def __post_init__(self):
        seen: dict[str, str] = {}
        for n in self.root.walk():
            for f in n.features:
                if f in seen:
                    raise ValueError(f"feature {f!r} belongs to both {seen[f]!r} and {n.name!r}; a join tree has one owner for each")
                seen[f] = n.name
        for f in [*self.features, *([self.label] if self.label else [])]:
            if f not in seen:
                raise ValueError(f"no relation of the join tree owns {f!r}; features over several relations need strategy='join'")

    @property
    def variables(self) -> tuple[str, ...]:
        return (*self.features, *([self.label] if self.label else []))

    def joined(self) -> DataFrame:
        """The training relation itself: one row for each join result, features and label as columns, ``_mult`` in it."""

        def build(n: Node, tag: str) -> DataFrame:
            cols = {c for c in n.key} | {c for ch in n.children for c in ch.parent_key}
            df = n.frame.select(
                *[F.col(c).alias(f"{tag}.{c}") for c in sorted(cols)],
                *[F.expr(e).alias(f) for f, e in n.features.items()],
                (F.expr(n.mult) if n.mult else F.lit(1)).cast("long").alias(f"{tag}.{MULT}"),
            )
            for k, ch in enumerate(n.children):
                sub = f"{tag}_{k}"
                right = build(ch, sub)
                cond = [F.col(f"`{tag}.{a}`") == F.col(f"`{sub}.{b}`") for a, b in zip(ch.parent_key, ch.key, strict=True)]
                df = df.join(right, cond).withColumn(f"{tag}.{MULT}", F.col(f"`{tag}.{MULT}`") * F.col(f"`{sub}.{MULT}`"))
                df = df.drop(*[c for c in right.columns if "." in c])
            return df

        out = build(self.root, "r")
        wanted = [n for n in self.root.subtree()]
        out = out.select(*sorted(wanted), F.col(f"`r.{MULT}`").alias(MULT))
        return out.dropna(subset=list(self.variables))

    def with_features(self, change: dict[str, str]) -> FeatureQuery:
        """The same query with some features' expressions replaced, each in its own relation."""

        def copy(n: Node) -> Node:
            return replace(n, features={f: change.get(f, e) for f, e in n.features.items()}, children=[copy(c) for c in n.children])

        return FeatureQuery(copy(self.root), self.features, self.label)


def write_trie(df: DataFrame, table: str, levels: list[str], buckets: int = 64, mode: str = "overwrite") -> None:
    """Store a relation nested by its join attributes: bucketed by the first level, sorted by all, so that later
    joins and groupings on the first level need no exchange."""
    df.write.mode(mode).bucketBy(buckets, levels[0]).sortBy(*levels).format("parquet").saveAsTable(table)
