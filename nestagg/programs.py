"""Programs of the language over the given tables, lowered to DataFrames: the general route to every workload."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import samples
from .frontend import la, sql
from .ir import parse, to_text
from .operators.lower import lower
from .operators.relational import _A, _B, _EVENTS_OF, _ORDERS_OF, _V, counts, sparse, vector
from .rewrite import pipeline
from .sources.catalog import Catalog, read_table

STAGES = ("source", "fuse_producer", "peephole", "factor_relations", "memo_views", "fuse", "nest", "hoist")


def catalog(spark: SparkSession, sf_dir: str) -> Catalog:
    """The running example's three relations out of the given tables."""
    c = Catalog(spark, sf_dir)
    t = lambda n: read_table(spark, sf_dir, n)
    c.from_df("sales", t("lineitem").select(F.col("l_partkey").alias("item"), F.col("l_suppkey").alias("store"), F.col("l_quantity").cast("long").alias("units")))
    c.from_df("stores", t("supplier").select(F.col("s_suppkey").alias("store"), F.col("s_nationkey").cast("long").alias("city")), ("store",))
    c.from_df("items", t("part").select(F.col("p_partkey").alias("item"), F.col("p_size").cast("long").alias("price")), ("item",))
    return c


def stages():
    return pipeline.aggregate_stages({"cp": samples.moment("city", "price"), "cc": samples.moment("city", "city")}, ("store", "item"))


def _stage(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        c = catalog(spark, sf_dir)
        e = dict(stages())[name]
        if isinstance(e, dict):
            parts = [lower(x, c).select(F.lit(k).alias("entry"), F.col("value").cast("long").alias("value")) for k, x in e.items()]
            return parts[0].unionByName(parts[1])
        row = lower(e, c)
        return row.select(F.explode(F.array(*[F.struct(F.lit(k).alias("entry"), F.col(k).cast("long").alias("value")) for k in ("cp", "cc")])).alias("e")).select("e.*")

    return run


_ENTRIES = "WITH q AS (SELECT s_nationkey::BIGINT AS c, p_size::BIGINT AS p FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey) SELECT 'cp' AS entry, sum(c * p)::BIGINT AS value FROM q UNION ALL SELECT 'cc', sum(c * c)::BIGINT FROM q"


def _join(text: str):
    def run(spark, sf_dir):
        return lower(parse(text), catalog(spark, sf_dir)).withColumnRenamed("value", "mult")

    return run


_JOIN_SQL = "SELECT l_partkey AS item, l_suppkey AS store, s_nationkey::BIGINT AS city, p_size::BIGINT AS price, l_quantity::BIGINT AS units, count(*)::BIGINT AS mult FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey GROUP BY ALL"


def _algebra(formula: str, keys: list[str], names: list[str], given: bool = False):
    """``given`` takes the vectors from the tables: orders by customer for v, events by customer for w."""

    def run(spark, sf_dir):
        c = Catalog(spark, sf_dir)
        if given:
            c.from_df("v", counts(spark, sf_dir, "orders", "o_custkey"))
            c.from_df("w", counts(spark, sf_dir, "events", "user_id"))
        else:
            emb = read_table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row"), F.posexplode("embedding").alias("col", "v")).select("row", "col", F.col("v").cast("double").alias("val"))
            c.from_df("A", emb)
            c.from_df("B", sparse(spark, sf_dir))
            c.from_df("v", vector(spark))
        nested = {"A": ("row", "col", "val"), "B": ("row", "col", "val"), "v": ("idx", "val"), "w": ("idx", "val")}
        e, _, _ = la.translate(formula, {"A": "matrix", "B": "matrix", "v": "vector", "w": "vector"})
        got = lower(e, c, nested)
        return got.toDF(*keys, "val").select(*names, (F.round("val", 4) + 0.0).alias("val")) if keys else got.select((F.round("value", 4) + 0.0).alias("val"))

    return run


def _sql(text: str):
    def run(spark, sf_dir):
        schema = {t: read_table(spark, sf_dir, t).columns for t in ("lineitem", "supplier", "nation", "region", "orders", "customer")}
        return sql.run(text, Catalog(spark, sf_dir), schema)

    return run


_SQL1 = "SELECT n_name, SUM(l_quantity) AS qty, COUNT(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey WHERE l_linenumber BETWEEN 2 AND 4 AND l_quantity > 10 GROUP BY n_name"
_SQL2 = "SELECT r_name, COUNT(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name"


def queries() -> dict:
    return {
        **{f"prog_stage_{s}": _stage(s) for s in STAGES},
        "prog_join": _join(samples.JOIN),
        "prog_join_cond": _join(samples.JOIN_CONDITIONAL),
        "prog_group": lambda s, d: lower(parse(samples.GROUP), catalog(s, d)).withColumnRenamed("value", "units"),
        "prog_la_matvec": _algebra("A @ v", ["row"], ["row"]),
        "prog_la_vecmat": _algebra("v @ A", ["col"], ["col"]),
        "prog_la_transpose": _algebra("B'", ["row", "col"], ["row", "col"]),
        "prog_la_dot": _algebra("v @ w", [], [], given=True),
        "prog_la_axpy": _algebra("2 * v - w", ["idx"], ["idx"], given=True),
        "prog_sql_nation": _sql(_SQL1),
        "prog_sql_region": _sql(_SQL2),
    }


def oracle_sql() -> dict[str, str]:
    return {
        **{f"prog_stage_{s}": _ENTRIES for s in STAGES},
        "prog_join": _JOIN_SQL,
        "prog_join_cond": _JOIN_SQL,
        "prog_group": "SELECT l_suppkey AS store, sum(l_quantity)::BIGINT AS units FROM lineitem GROUP BY ALL",
        "prog_la_matvec": f"SELECT a.row, round(sum(a.val * v.val), 4) + 0.0 AS val FROM ({_A}) a JOIN ({_V}) v ON a.col = v.idx GROUP BY a.row",
        "prog_la_vecmat": f"SELECT a.col, round(sum(a.val * v.val), 4) + 0.0 AS val FROM ({_A}) a JOIN ({_V}) v ON a.row = v.idx GROUP BY a.col",
        "prog_la_transpose": f"SELECT col AS row, row AS col, round(val, 4) + 0.0 AS val FROM ({_B})",
        "prog_la_dot": f"SELECT coalesce(sum(a.val * b.val), 0.0) + 0.0 AS val FROM ({_ORDERS_OF}) a JOIN ({_EVENTS_OF}) b USING (idx)",
        "prog_la_axpy": f"SELECT idx, sum(val) + 0.0 AS val FROM (SELECT idx, 2 * val AS val FROM ({_ORDERS_OF}) UNION ALL SELECT idx, -val FROM ({_EVENTS_OF})) GROUP BY idx",
        "prog_sql_nation": _SQL1.replace("COUNT(*)", "COUNT(*)::BIGINT"),
        "prog_sql_region": _SQL2.replace("COUNT(*)", "COUNT(*)::BIGINT"),
    }


def describe() -> str:
    """Every sample in the language's text form."""
    return "\n".join(f"{n}: {to_text(parse(t))}" for n, t in samples.ALL.items())
