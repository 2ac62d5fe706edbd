"""Database programs and the relational operators around the methods, each with its SQL.

Every entry is (query, SQL): the query is plain DataFrame code over the given
tables, the SQL is what an independent engine computes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import columns as C
from ..sources.catalog import MULT, collapsed, read_table
from ..streaming import moments as S
from . import la


def _t(spark: SparkSession, d: str, *names: str):
    got = [read_table(spark, d, n) for n in names]
    return got[0] if len(got) == 1 else got


REGISTRY: dict[str, tuple] = {}


def entry(name: str, sql: str | None):
    def put(f):
        REGISTRY[name] = (f, sql)
        return f

    return put


def each(**variants):
    """Register one function under several names with a keyword each."""

    def put(f):
        for name, (arg, sql) in variants.items():
            REGISTRY[name] = ((lambda a: lambda s, d: f(s, d, a))(arg), sql)
        return f

    return put


# --- database programs ----------------------------------------------------

_STAR = "SELECT l_partkey AS i, l_suppkey AS s, s_nationkey AS c, p_retailprice AS p, count(*)::BIGINT AS mult FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey GROUP BY ALL"


@each(db_star_join=("factor", _STAR), db_star_join_cond=("conditional", _STAR))
def _star(spark, d, how):
    """The three-relation join as a dictionary from records to multiplicities."""
    li, su, pa = _t(spark, d, "lineitem", "supplier", "part")
    joined = li.join(su, F.col("l_suppkey") == F.col("s_suppkey")).join(pa, F.col("l_partkey") == F.col("p_partkey"))
    if how == "conditional":
        joined = li.join(su).join(pa).where((F.col("l_suppkey") == F.col("s_suppkey")) & (F.col("l_partkey") == F.col("p_partkey")))
    out = joined.select(F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("s"), F.col("s_nationkey").alias("c"), F.col("p_retailprice").alias("p"))
    return collapsed(out).withColumnRenamed(MULT, "mult")


@entry("db_product_predicate", "SELECT n_name, r_name, 1::BIGINT AS mult FROM nation, region WHERE n_regionkey = r_regionkey")
def _(spark, d):
    """The literal program: a product of two small relations with the predicate as a 0/1 factor; zeros go."""
    n, r = _t(spark, d, "nation", "region")
    return n.crossJoin(r).select("n_name", "r_name", (F.col("n_regionkey") == F.col("r_regionkey")).cast("long").alias("mult")).where("mult <> 0")


@entry("db_filter_sum", "SELECT round(sum(l_extendedprice * l_discount), 4) AS revenue, count(*)::BIGINT AS n FROM lineitem WHERE l_shipdate >= TIMESTAMP '1994-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' AND l_discount BETWEEN 0.02 AND 0.07 AND l_quantity < 24")
def _(spark, d):
    li = _t(spark, d, "lineitem").where((F.col("l_shipdate") >= F.lit("1994-01-01").cast("timestamp_ntz")) & (F.col("l_shipdate") < F.lit("1996-01-01").cast("timestamp_ntz")) & F.col("l_discount").between(0.02, 0.07) & (F.col("l_quantity") < 24))
    return li.agg(F.round(F.sum(F.col("l_extendedprice") * F.col("l_discount")), 4).alias("revenue"), F.count(F.lit(1)).cast("long").alias("n"))


@entry("db_pricing_summary", "SELECT l_returnflag, l_linestatus, sum(l_quantity) AS qty, round(sum(l_extendedprice), 2) AS price, round(avg(l_discount), 6) AS disc, count(*)::BIGINT AS n FROM lineitem GROUP BY ALL")
def _(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("qty"), F.round(F.sum("l_extendedprice"), 2).alias("price"), F.round(F.avg("l_discount"), 6).alias("disc"), F.count(F.lit(1)).cast("long").alias("n"))


@entry("db_join_group", "SELECT r_name, n_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def _(spark, d):
    li, o, c, n, r = _t(spark, d, "lineitem", "orders", "customer", "nation", "region")
    # the sum per order is pushed below the joins
    per = li.groupBy("l_orderkey").agg(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("rev"))
    j = per.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    j = j.join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name", "n_name").agg(F.round(F.sum("rev"), 2).alias("revenue"))


@entry("db_count_distinct_group", "SELECT l_suppkey, count(DISTINCT l_partkey)::BIGINT AS parts FROM lineitem GROUP BY ALL")
def _(spark, d):
    return _t(spark, d, "lineitem").select("l_suppkey", "l_partkey").distinct().groupBy("l_suppkey").agg(F.count(F.lit(1)).cast("long").alias("parts"))


@entry("db_min_max", "SELECT p_brand, min(p_retailprice) AS lo, max(p_retailprice) AS hi, min(p_size) AS small, max(p_size) AS big FROM part GROUP BY ALL")
def _(spark, d):
    return _t(spark, d, "part").groupBy("p_brand").agg(F.min("p_retailprice").alias("lo"), F.max("p_retailprice").alias("hi"), F.min("p_size").alias("small"), F.max("p_size").alias("big"))


@each(
    db_exists=("left_semi", "SELECT o_orderkey, o_custkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 45)"),
    db_not_exists=("left_anti", "SELECT o_orderkey, o_custkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 45)"),
)
def _(spark, d, how):
    o, li = _t(spark, d, "orders", "lineitem")
    return o.join(li.where("l_quantity > 45"), F.col("o_orderkey") == F.col("l_orderkey"), how).select("o_orderkey", "o_custkey")


@entry("db_nested_query", "WITH v AS (SELECT l_partkey, 0.5 * avg(l_quantity) AS cut FROM lineitem GROUP BY l_partkey) SELECT p_brand, round(sum(l_extendedprice), 2) AS total, count(*)::BIGINT AS n FROM lineitem JOIN v USING (l_partkey) JOIN part ON l_partkey = p_partkey WHERE l_quantity < cut GROUP BY p_brand")
def _(spark, d):
    li, p = _t(spark, d, "lineitem", "part")
    v = li.groupBy("l_partkey").agg((0.5 * F.avg("l_quantity")).alias("cut"))
    j = li.join(v, "l_partkey").where("l_quantity < cut").join(p, F.col("l_partkey") == F.col("p_partkey"))
    return j.groupBy("p_brand").agg(F.round(F.sum("l_extendedprice"), 2).alias("total"), F.count(F.lit(1)).cast("long").alias("n"))


@entry("db_having_topk", "SELECT o_custkey, round(sum(o_totalprice), 2) AS total, count(*)::BIGINT AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 5 ORDER BY total DESC, o_custkey LIMIT 10")
def _(spark, d):
    g = _t(spark, d, "orders").groupBy("o_custkey").agg(F.round(F.sum("o_totalprice"), 2).alias("total"), F.count(F.lit(1)).cast("long").alias("n"))
    return g.where("n >= 5").orderBy(F.col("total").desc(), "o_custkey").limit(10)


@entry("db_m2m_join_agg", "SELECT o_orderpriority, count(*)::BIGINT AS n, sum(CAST(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS k FROM orders JOIN events ON user_id = o_custkey GROUP BY o_orderpriority")
def _(spark, d):
    """Many-to-many: the events' count and sum are one view by user, so no pair of rows is formed."""
    o, e = _t(spark, d, "orders", "events")
    v = e.groupBy("user_id").agg(F.count(F.lit(1)).alias("m"), F.sum(F.get_json_object("props", "$.k").cast("long")).alias("ks"))
    w = o.groupBy("o_custkey", "o_orderpriority").agg(F.count(F.lit(1)).alias("om"))
    return w.join(v, F.col("o_custkey") == F.col("user_id")).groupBy("o_orderpriority").agg(F.sum(F.col("om") * F.col("m")).cast("long").alias("n"), F.sum(F.col("om") * F.col("ks")).cast("long").alias("k"))


_KEYS = "SELECT c_nationkey AS k FROM customer {op} SELECT s_nationkey AS k FROM supplier"


@each(
    db_union_bag=("unionAll", "SELECT k, count(*)::BIGINT AS mult FROM (" + _KEYS.format(op="UNION ALL") + ") GROUP BY k"),
    db_intersect=("intersectAll", "SELECT k, count(*)::BIGINT AS mult FROM (" + _KEYS.format(op="INTERSECT ALL") + ") GROUP BY k"),
    db_except=("exceptAll", "SELECT k, count(*)::BIGINT AS mult FROM (" + _KEYS.format(op="EXCEPT ALL") + ") GROUP BY k"),
    op_union_bag=("unionAll", "SELECT k, count(*)::BIGINT AS mult FROM (" + _KEYS.format(op="UNION ALL") + ") GROUP BY k"),
    op_intersect_all=("intersectAll", "SELECT k, count(*)::BIGINT AS mult FROM (" + _KEYS.format(op="INTERSECT ALL") + ") GROUP BY k"),
    op_except_all=("exceptAll", "SELECT k, count(*)::BIGINT AS mult FROM (" + _KEYS.format(op="EXCEPT ALL") + ") GROUP BY k"),
)
def _(spark, d, how):
    """Dictionary addition, minimum and difference of bags."""
    c, s = _t(spark, d, "customer", "supplier")
    a, b = c.select(F.col("c_nationkey").alias("k")), s.select(F.col("s_nationkey").alias("k"))
    return collapsed(getattr(a, how)(b)).withColumnRenamed(MULT, "mult")


# --- linear algebra -------------------------------------------------------

_A = "SELECT vec_id AS row, (generate_subscripts(embedding, 1) - 1)::INTEGER AS col, unnest(embedding)::DOUBLE AS val FROM embeddings"
_B = "SELECT l_suppkey AS row, l_partkey AS col, sum(l_quantity) AS val FROM lineitem GROUP BY ALL"
_V = "SELECT i::INTEGER AS idx, (i % 7 - 3)::DOUBLE AS val FROM range(64) t(i)"
# vectors of the given tables; whole numbers, so that sums and products are exact
_ORDERS_OF = "SELECT o_custkey AS idx, count(*)::DOUBLE AS val FROM orders GROUP BY ALL"
_QUANTITY_OF = "SELECT l_suppkey AS idx, sum(l_quantity) AS val FROM lineitem GROUP BY ALL"
_CUSTOMERS_OF = "SELECT c_nationkey AS idx, count(*)::DOUBLE AS val FROM customer GROUP BY ALL"
_EVENTS_OF = "SELECT user_id AS idx, count(*)::DOUBLE AS val FROM events GROUP BY ALL"


def dense(spark, d) -> DataFrame:
    return _t(spark, d, "embeddings").select(F.col("vec_id").alias("row"), F.posexplode("embedding").alias("col", "v")).select("row", "col", F.col("v").cast("double").alias("val"))


def dense_rows(spark, d) -> DataFrame:
    return _t(spark, d, "embeddings").select(F.col("vec_id").alias("row"), F.col("embedding").cast("array<double>").alias("vals"))


def sparse(spark, d) -> DataFrame:
    return _t(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("row"), F.col("l_partkey").alias("col")).agg(F.sum("l_quantity").alias("val"))


def vector(spark, n=64, m=7) -> DataFrame:
    return spark.range(n).select(F.col("id").cast("int").alias("idx"), (F.col("id") % m - m // 2).cast("double").alias("val"))


def counts(spark, d, table: str, key: str) -> DataFrame:
    """The vector of how often each key occurs."""
    return _t(spark, d, table).groupBy(F.col(key).alias("idx")).agg(F.count(F.lit(1)).cast("double").alias("val"))


def _r(df, *keys):
    return df.select(*keys, (F.round("val", 4) + 0.0).alias("val"))


_ADD = "SELECT idx, sum(val) AS val FROM ({a} UNION ALL SELECT idx, {k} * val FROM ({b})) GROUP BY idx"


@each(la_vec_add=("add", _ADD.format(a=_ORDERS_OF, b=_EVENTS_OF, k="1.0")), la_vec_sub=("sub", _ADD.format(a=_ORDERS_OF, b=_EVENTS_OF, k="-1.0")))
def _(spark, d, how):
    """Orders by customer and events by customer; a customer may have either."""
    a, b = counts(spark, d, "orders", "o_custkey"), counts(spark, d, "events", "user_id")
    return (la.vec_add if how == "add" else la.vec_sub)(a, b).select("idx", (F.col("val") + 0.0).alias("val"))


@entry("la_vec_scale", f"SELECT idx, 2.5 * val + 0.0 AS val FROM ({_ORDERS_OF})")
def _(spark, d):
    return la.vec_scale(counts(spark, d, "orders", "o_custkey"), 2.5).select("idx", (F.col("val") + 0.0).alias("val"))


@entry("la_dot", f"SELECT coalesce(sum(a.val * b.val), 0.0) AS val FROM ({_ORDERS_OF}) a JOIN ({_EVENTS_OF}) b USING (idx)")
def _(spark, d):
    """Orders by customer times events by customer."""
    return la.dot(counts(spark, d, "orders", "o_custkey"), counts(spark, d, "events", "user_id"))


@entry("la_outer", f"SELECT a.idx AS row, b.idx AS col, a.val * b.val + 0.0 AS val FROM ({_QUANTITY_OF}) a, ({_CUSTOMERS_OF}) b")
def _(spark, d):
    """Quantity by supplier times customers by nation."""
    qty = _t(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("idx")).agg(F.sum("l_quantity").alias("val"))
    return la.outer(qty, counts(spark, d, "customer", "c_nationkey")).select("row", "col", (F.col("val") + 0.0).alias("val"))


@entry("la_mat_add", f"SELECT row, col, round(sum(val), 4) + 0.0 AS val FROM ({_B} UNION ALL SELECT l_suppkey, l_linenumber, l_tax FROM lineitem) GROUP BY row, col")
def _(spark, d):
    extra = _t(spark, d, "lineitem").select(F.col("l_suppkey").alias("row"), F.col("l_linenumber").cast("long").alias("col"), F.col("l_tax").alias("val"))
    return _r(la.mat_add(sparse(spark, d), extra), "row", "col")


@entry("la_mat_scale", f"SELECT row, col, 0.5 * val AS val FROM ({_B})")
def _(spark, d):
    return la.mat_scale(sparse(spark, d), 0.5)


@entry("la_hadamard", f"SELECT a.row, a.col, a.val * b.val AS val FROM ({_B}) a JOIN (SELECT l_suppkey AS row, l_partkey AS col, count(*)::DOUBLE AS val FROM lineitem WHERE l_linenumber = 1 GROUP BY ALL) b USING (row, col)")
def _(spark, d):
    ones = _t(spark, d, "lineitem").where("l_linenumber = 1").groupBy(F.col("l_suppkey").alias("row"), F.col("l_partkey").alias("col")).agg(F.count(F.lit(1)).cast("double").alias("val"))
    return la.hadamard(sparse(spark, d), ones)


@entry("la_transpose", f"SELECT col AS row, row AS col, val FROM ({_B})")
def _(spark, d):
    return la.transpose(sparse(spark, d))


_MV = f"SELECT a.row, round(sum(a.val * v.val), 4) + 0.0 AS val FROM ({_A}) a JOIN ({_V}) v ON a.col = v.idx GROUP BY a.row"


@each(la_matvec=("coo", _MV), la_matvec_hash=("hash", _MV), la_matvec_tree=("tree", _MV), la_matvec_sorted=("sorted", _MV), la_matvec_nested=("rows", _MV))
def _(spark, d, how):
    if how == "rows":
        return _r(la.matvec_rows(dense_rows(spark, d), [i % 7 - 3 for i in range(64)]), "row")
    return _r(la.matvec(dense(spark, d), vector(spark), layout="auto" if how == "coo" else how), "row")


@entry("la_matvec_sparse", f"SELECT s_suppkey AS row, coalesce(round(x.val, 4), 0.0) + 0.0 AS val FROM supplier LEFT JOIN (SELECT row, sum(b.val * v.val) AS val FROM ({_B}) b JOIN ({_V}) v ON b.col = v.idx GROUP BY row) x ON s_suppkey = x.row")
def _(spark, d):
    """Rows without a matching entry stay, with value zero."""
    return _r(la.matvec(sparse(spark, d), vector(spark), rows=_t(spark, d, "supplier").select(F.col("s_suppkey").alias("row"))), "row")


@entry("la_vecmat", f"SELECT a.col, round(sum(a.val * v.val), 4) + 0.0 AS val FROM ({_A}) a LEFT JOIN ({_V}) v ON a.row = v.idx GROUP BY a.col")
def _(spark, d):
    return _r(la.vecmat(vector(spark), dense(spark, d)), "col")


@entry("la_matmul", f"SELECT a.row, b.col, round(sum(a.val * b.val), 4) + 0.0 AS val FROM (SELECT l_suppkey AS row, l_linenumber::BIGINT AS col, sum(l_quantity) AS val FROM lineitem GROUP BY ALL) a JOIN (SELECT l_linenumber::BIGINT AS row, l_returnflag AS col, sum(l_discount) AS val FROM lineitem GROUP BY ALL) b ON a.col = b.row GROUP BY a.row, b.col")
def _(spark, d):
    li = _t(spark, d, "lineitem")
    a = li.groupBy(F.col("l_suppkey").alias("row"), F.col("l_linenumber").cast("long").alias("col")).agg(F.sum("l_quantity").alias("val"))
    b = li.groupBy(F.col("l_linenumber").cast("long").alias("row"), F.col("l_returnflag").alias("col")).agg(F.sum("l_discount").alias("val"))
    return _r(la.matmul(a, b), "row", "col")


@entry("la_gram", "WITH b AS (SELECT l_suppkey AS row, l_linenumber AS col, sum(l_quantity) AS val FROM lineitem GROUP BY ALL) SELECT a.col AS i, c.col AS j, sum(a.val * c.val) AS val FROM b a JOIN b c ON a.row = c.row AND a.col <= c.col GROUP BY ALL")
def _(spark, d):
    return la.gram(_t(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("row"), F.col("l_linenumber").alias("col")).agg(F.sum("l_quantity").alias("val")))


@each(
    la_row_sums=("row_sums", f"SELECT row, sum(val) AS val FROM ({_B}) GROUP BY row"),
    la_col_sums=("col_sums", f"SELECT col, sum(val) AS val FROM ({_B}) GROUP BY col"),
    la_trace=("trace", f"SELECT sum(val) AS val FROM ({_B}) WHERE row = col"),
    la_frobenius=("frobenius", f"SELECT round(sqrt(sum(val * val)), 6) AS val FROM ({_B})"),
)
def _(spark, d, how):
    out = getattr(la, how)(sparse(spark, d))
    return out.select(F.round("val", 6).alias("val")) if how == "frobenius" else out


# --- operators around the methods -----------------------------------------


@entry("op_scan_project", "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net FROM lineitem")
def _(spark, d):
    return _t(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("net"))


@entry("op_filter_compound", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE (l_quantity BETWEEN 10 AND 20 OR l_returnflag IN ('R', 'A')) AND NOT l_linestatus = 'O'")
def _(spark, d):
    li = _t(spark, d, "lineitem")
    return li.where((F.col("l_quantity").between(10, 20) | F.col("l_returnflag").isin("R", "A")) & ~(F.col("l_linestatus") == "O")).select("l_orderkey", "l_linenumber")


@entry("op_bag_collapse", "SELECT l_partkey, l_suppkey, count(*)::BIGINT AS mult FROM lineitem GROUP BY ALL")
def _(spark, d):
    return collapsed(_t(spark, d, "lineitem").select("l_partkey", "l_suppkey")).withColumnRenamed(MULT, "mult")


_OC = "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey"


@each(op_join_broadcast=("hash", _OC), op_join_shuffle_hash=("shuffle_hash", _OC), op_join_merge=("sorted", _OC))
def _(spark, d, how):
    from ..plans.layout import arrange

    o, c = _t(spark, d, "orders", "customer")
    c = c.hint("shuffle_hash") if how == "shuffle_hash" else arrange(c, ("c_custkey",), how)
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment")


@entry("op_left_join_zero", "SELECT o_orderkey, count(l_orderkey)::BIGINT AS n FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def _(spark, d):
    o, li = _t(spark, d, "orders", "lineitem")
    v = li.groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("m"))
    return o.join(v, F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("m", F.lit(0)).cast("long").alias("n"))


@each(
    op_semi=("left_semi", "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)"),
    op_anti=("left_anti", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)"),
)
def _(spark, d, how):
    o, li = _t(spark, d, "orders", "lineitem")
    return o.join(li, F.col("o_orderkey") == F.col("l_orderkey"), how).select("o_orderkey")


@entry("op_theta_join", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey")
def _(spark, d):
    n = _t(spark, d, "nation")
    return n.alias("a").join(n.alias("b"), F.expr("a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey")).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b"))


@entry("op_interval_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _(spark, d):
    """Rows of one user at most an hour apart: an equi-join on (user, hour) with the hour before, then the range."""
    e = _t(spark, d, "events").select("event_id", "user_id", "ts")
    return C.interval_join(e, e, on="user_id", left_time="ts", right_time="ts", seconds=3600, left_id="event_id", right_id="event_id")


@entry("op_asof_join", "SELECT e.event_id, max(o.o_orderdate) AS last_order FROM events e LEFT JOIN orders o ON o.o_custkey = e.user_id AND o.o_orderdate <= e.ts GROUP BY e.event_id")
def _(spark, d):
    """For each event, its user's last order up to then: one sorted pass over both relations, no pairs."""
    e, o = _t(spark, d, "events", "orders")
    rows = e.select(F.col("user_id").alias("k"), "ts", "event_id", F.lit(None).cast("timestamp_ntz").alias("od")).unionByName(o.select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), F.lit(None).cast("long").alias("event_id"), F.col("o_orderdate").alias("od")))
    w = Window.partitionBy("k").orderBy("ts", F.col("event_id").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("last_order", F.last("od", ignorenulls=True).over(w)).where("event_id is not null").select("event_id", "last_order")


@entry("op_group_multi", "SELECT l_suppkey, sum(l_quantity) AS q, round(sum(l_tax), 4) AS t, min(l_linenumber) AS lo, max(l_linenumber) AS hi, count(*)::BIGINT AS n FROM lineitem GROUP BY l_suppkey")
def _(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_suppkey").agg(F.sum("l_quantity").alias("q"), F.round(F.sum("l_tax"), 4).alias("t"), F.min("l_linenumber").alias("lo"), F.max("l_linenumber").alias("hi"), F.count(F.lit(1)).cast("long").alias("n"))


@entry("op_having", "SELECT l_partkey, sum(l_quantity) AS q FROM lineitem GROUP BY l_partkey HAVING sum(l_quantity) > 900")
def _(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_partkey").agg(F.sum("l_quantity").alias("q")).where("q > 900")


@entry("op_distinct_agg", "SELECT l_suppkey, count(DISTINCT l_partkey)::BIGINT AS parts, count(DISTINCT l_returnflag)::BIGINT AS flags FROM lineitem GROUP BY l_suppkey")
def _(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_returnflag").alias("flags"))


_SETS = "SELECT o_orderstatus, o_orderpriority, count(*)::BIGINT AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY {}"


@each(op_cube=("cube", _SETS.format("CUBE (o_orderstatus, o_orderpriority)")), op_rollup=("rollup", _SETS.format("ROLLUP (o_orderstatus, o_orderpriority)")))
def _(spark, d, how):
    return getattr(_t(spark, d, "orders"), how)("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).cast("long").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@entry("op_grouping_sets", _SETS.format("GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"))
def _(spark, d):
    return _t(spark, d, "orders").groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).cast("long").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


def _win():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


@each(
    op_window_rank=(lambda: F.row_number().over(_win()).cast("long"), "SELECT o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)::BIGINT AS v FROM orders"),
    op_window_lag=(lambda: F.lag("o_orderkey").over(_win()), "SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS v FROM orders"),
    op_window_running=(lambda: F.round(F.sum("o_totalprice").over(_win().rowsBetween(Window.unboundedPreceding, 0)), 2), "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS v FROM orders"),
)
def _(spark, d, value):
    return _t(spark, d, "orders").select("o_orderkey", value().alias("v"))


@entry("op_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def _(spark, d):
    return _t(spark, d, "orders").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice")


@entry("op_array_dot", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2 FROM embeddings")
def _(spark, d):
    return _t(spark, d, "embeddings").select("vec_id", F.round(C.array_dot(F.col("embedding"), F.col("embedding")), 4).alias("norm2"))


@entry("op_map_merge", "SELECT conv_id, role, sum(length(text))::BIGINT AS chars FROM conversations GROUP BY ALL")
def _(spark, d):
    """Dictionary addition inside a cell: one map a conversation, merged turn by turn."""
    per = _t(spark, d, "conversations").groupBy("conv_id").agg(F.collect_list(F.create_map("role", F.length("text").cast("long"))).alias("ms"))
    return per.select("conv_id", F.explode(F.aggregate("ms", F.create_map().cast("map<string,bigint>"), C.map_add)).alias("role", "chars"))


@entry("op_nest_unnest", "SELECT l_suppkey AS s, l_partkey AS i, count(*)::BIGINT AS m FROM lineitem GROUP BY ALL")
def _(spark, d):
    """The relation nested by its join attributes, and flat again."""
    bag = collapsed(_t(spark, d, "lineitem").select(F.col("l_suppkey").alias("s"), F.col("l_partkey").alias("i")))
    nested = bag.groupBy("s").agg(F.collect_list(F.struct("i", F.col(MULT).alias("m"))).alias("items"))
    return nested.select("s", F.explode("items").alias("x")).select("s", "x.i", "x.m")


@entry("op_json", "SELECT event_type, sum(CAST(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS k FROM events GROUP BY event_type")
def _(spark, d):
    return _t(spark, d, "events").groupBy("event_type").agg(F.sum(F.get_json_object("props", "$.k").cast("long")).alias("k"))


@entry("op_date_parts", "SELECT year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, count(*)::BIGINT AS n FROM orders GROUP BY ALL")
def _(spark, d):
    return _t(spark, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).cast("long").alias("n"))


@entry("op_string_features", "SELECT doc_id, length(text)::BIGINT AS chars, len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+'))::BIGINT AS words FROM documents")
def _(spark, d):
    return _t(spark, d, "documents").select("doc_id", F.length("text").cast("long").alias("chars"), F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+")).cast("long").alias("words"))


# --- batch twins of the streaming operators -------------------------------

_EV = "SELECT event_type, ts, user_id, floor(value)::BIGINT AS v FROM events"


@entry("stream_tumbling_twin", f"SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*)::BIGINT AS n, sum(v)::BIGINT AS v, sum(v * v)::BIGINT AS vv FROM ({_EV}) GROUP BY 1, 2")
def _(spark, d):
    return S.batch_twin(_t(spark, d, "events"), "tumbling")


@entry("stream_sliding_twin", f"SELECT time_bucket(INTERVAL 1 DAY, ts) - o * INTERVAL 1 DAY AS start, event_type, count(*)::BIGINT AS n, sum(v)::BIGINT AS v, sum(v * v)::BIGINT AS vv FROM ({_EV}), range(2) t(o) GROUP BY 1, 2")
def _(spark, d):
    return S.batch_twin(_t(spark, d, "events"), "sliding")


@entry("stream_session_twin", "WITH g AS (SELECT user_id, ts, floor(value)::BIGINT AS v, CASE WHEN ts - lag(ts) OVER w < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, count(*)::BIGINT AS n, sum(v)::BIGINT AS v, sum(v * v)::BIGINT AS vv FROM s GROUP BY user_id, k")
def _(spark, d):
    return S.batch_twin(_t(spark, d, "events"), "session")


def queries() -> dict:
    return {k: f for k, (f, _) in REGISTRY.items()}


def oracle_sql() -> dict[str, str]:
    return {k: sql for k, (_, sql) in REGISTRY.items() if sql}
