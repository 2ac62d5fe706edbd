"""Mixing sources to target weights.

Every row gets a hash-random key.  Rows that agree in source, id and size are
counted first and placed as one group, so an id (or null) that a third of all rows
share is as many entries as it has sizes.  Within each source the groups are
range-split by the key's leading digits; word totals of those ranges give the
prefix sums between ranges, and a window inside each range gives the rest, so a
source that holds a third of all rows is still worked on by many tasks.  Each
source is cut at its exact budget; a budget above the source's size repeats whole
epochs.

Nulls and ties: a null text has size 0; a null source is a source of its own,
after all others; a null id hashes as the empty text.  Rows that agree in key,
id and size are interchangeable.  An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .scratch import Scratch

#: Characters that end a word: a blank and the five controls from tab on.
BLANKS = r"[ \t\n\x0B\f\r]"
WORD = r"[^\x20\x09-\x0D]+"
#: Leading hex digits of the key that name a range: 4096 ranges a source.
RANGE_DIGITS = 3


def word_count(text: Column) -> Column:
    """Number of words of a text, 0 for a null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def random_key(row_id: Column, seed: str) -> Column:
    """The row's place in its source's random order: reruns agree."""
    return F.md5(F.concat(F.lit(seed), F.coalesce(row_id.cast("string"), F.lit(""))).cast("binary"))


def source_targets(totals: DataFrame, weights: tuple[int, ...], share: float, max_epochs: int) -> DataFrame:
    """(source, source_size, target) from (source, source_size).

    Weights repeat over the sources in code point order, null last.  A target
    stops at ``max_epochs`` times its source; what is above goes to the others by
    weight.  The end of that resharing is a water level: with sources ordered by
    limit over weight, the level is the first that its own source can reach.
    One row for each source enters these windows, never one for each document.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    picked = F.element_at(F.array(*[F.lit(int(w)) for w in weights]), (F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))) + 1).cast("int"))
    ranked = totals.withColumn("weight", picked.cast("long")).withColumn("limit_", F.col("source_size") * F.lit(int(max_epochs)))
    by = [(F.col("limit_") / F.col("weight")).asc(), F.col("source").asc_nulls_last()]
    below = Window.orderBy(*by).rowsBetween(Window.unboundedPreceding, -1)
    here_on = Window.orderBy(*by).rowsBetween(Window.currentRow, Window.unboundedFollowing)
    everything = Window.orderBy(*by).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    level = (F.lit(float(share)) * F.sum("source_size").over(everything) - F.coalesce(F.sum("limit_").over(below), F.lit(0))) / F.sum("weight").over(here_on)
    levelled = ranked.withColumn("level", level).withColumn("open", F.col("level") * F.col("weight") <= F.col("limit_"))
    final = F.first(F.when(F.col("open"), F.col("level")), ignorenulls=True).over(everything)
    target = F.least(F.col("limit_").cast("double"), F.coalesce(final, F.lit(float("inf"))) * F.col("weight"))
    return levelled.withColumn("target", target).select("source", "source_size", "target")


#: Parts in which rows that repeat id, source and size are numbered.
NUMBERED_PARTS = 256
#: Rows of one group that a task writes at once; larger groups are dealt in runs of so many.
RUN_ROWS = 4096


def _placed(docs: DataFrame, id_col: str, text_col: str, source_col: str, weights: tuple[int, ...], share: float, max_epochs: int, seed: str) -> DataFrame:
    """One row for each group of rows that agree in id, source and size: doc_id, source, size, source_size, target,
    epochs (whole passes over every row), rows, and left (words that one more pass may still take from its first row on)."""
    sized = docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"))
    groups = sized.groupBy("doc_id", "source", "size").agg(F.count(F.lit(1)).alias("rows")).withColumn("key", random_key(F.col("doc_id"), seed))
    groups = Scratch(docs.sparkSession).keep(groups.withColumn("range", F.substring("key", 1, RANGE_DIGITS)), "mix-sizes")
    words = F.col("size") * F.col("rows")
    ranges = groups.groupBy("source", "range").agg(F.sum(words).alias("words"))
    targets = source_targets(ranges.groupBy("source").agg(F.sum("words").alias("source_size")), weights, share, max_epochs)
    before = Window.partitionBy("source").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    ranges = ranges.withColumn("before", F.coalesce(F.sum("words").over(before), F.lit(0))).drop("words")
    t, r = targets.alias("t"), ranges.alias("r")
    starts = r.join(t, F.col("r.source").eqNullSafe(F.col("t.source"))).select(F.col("r.source").alias("source"), "range", "before", "source_size", "target").alias("p")
    within = Window.partitionBy("source", "range").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    local = groups.withColumn("inside", F.coalesce(F.sum(words).over(within), F.lit(0))).alias("l")
    joined = local.join(starts, F.col("l.source").eqNullSafe(F.col("p.source")) & (F.col("l.range") == F.col("p.range")))
    budget = F.floor("target").cast("long")
    epochs = F.when(F.col("source_size") > 0, F.floor(budget / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    out = joined.select("doc_id", F.col("l.source").alias("source"), "size", "source_size", "target", "rows", epochs.alias("epochs"), (F.col("before") + F.col("inside")).alias("place"))
    return out.withColumn("left", budget - F.col("epochs") * F.col("source_size") - F.col("place")).drop("place")


def mix_sources(
    docs: DataFrame,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
    weights: tuple[int, ...] = (5, 2, 1),
    share: float = 1.5,
    max_epochs: int = 2,
    seed: str = "mix-1:",
) -> DataFrame:
    """How many words of every row the mix takes.

    Returns doc_id, source, size, source_size, target, taken, epochs (whole
    passes over the row) and cut (words of one more, partial pass).  The words
    taken of a source add up to its target's whole part.
    """
    groups = _placed(docs, id_col, text_col, source_col, weights, share, max_epochs, seed)
    runs = groups.withColumn("run", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("rows") - 1) / RUN_ROWS))))
    runs = runs.withColumn("size_of_run", F.least(F.lit(RUN_ROWS), F.col("rows") - F.col("run") * RUN_ROWS))
    large = F.col("rows") > RUN_ROWS
    # a group's runs go to many tasks
    dealt = runs.where(~large).unionByName(runs.where(large).repartition("doc_id", "source", "size", "run"))
    nth = F.explode(F.sequence(F.lit(0).cast("long"), F.col("size_of_run") - 1))
    out = dealt.withColumn("nth", nth).withColumn("nth", F.col("nth") + F.col("run") * RUN_ROWS)
    out = out.withColumn("cut", F.greatest(F.lit(0), F.least(F.col("size"), F.col("left") - F.col("nth") * F.col("size"))).cast("long"))
    return out.select("doc_id", "source", "size", "source_size", "target", "epochs", "cut", (F.col("epochs") * F.col("size") + F.col("cut")).alias("taken"))


def _numbered(rows: DataFrame, group: list[str], scratch: Scratch) -> DataFrame:
    """``rows`` with ``__nth``, their number from 0 among the rows of their group.

    Rows are dealt at random inside their group, written, and numbered part by
    part, so that no task holds a whole group.
    """
    rows = scratch.keep(rows.withColumn("__part", F.floor(F.rand(7) * NUMBERED_PARTS).cast("int")), "mix-repeated")
    parts = rows.groupBy(*group, "__part").agg(F.count(F.lit(1)).alias("__c"))
    before = Window.partitionBy(*group).orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.select(*[F.col(g).alias(f"{g}_p") for g in group], F.col("__part").alias("__part_p"), F.coalesce(F.sum("__c").over(before), F.lit(0)).alias("__before"))
    own = F.row_number().over(Window.partitionBy(*group, "__part").orderBy(F.lit(0))) - 1
    same = [F.col(g).eqNullSafe(F.col(f"{g}_p")) for g in (*group, "__part")]
    return rows.withColumn("__own", own).join(parts, same).withColumn("__nth", F.col("__own") + F.col("__before")).drop("__part", "__own", "__before", "__part_p", *[f"{g}_p" for g in group])


def mixed_rows(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: every row as often as it is taken whole, then the part of
    it that fills its source's budget; the columns of the input stay.  Rows that
    repeat id, source and size share what the mix takes of them all: as many as
    fit are taken whole, one in part, the others not."""
    id_col, text_col, source_col = options.get("id_col", "doc_id"), options.get("text_col", "text"), options.get("source_col", "source")
    scratch = Scratch(docs.sparkSession)
    given = {"weights": (5, 2, 1), "share": 1.5, "max_epochs": 2, "seed": "mix-1:", **options, "id_col": id_col, "text_col": text_col, "source_col": source_col}
    cut = F.greatest(F.lit(0), F.least(F.col("size") * F.col("rows"), F.col("left"))).cast("long")
    plan = _placed(docs, **given).select(F.col("doc_id").alias("__id"), F.col("source").alias("__source"), F.col("size").alias("__size"), F.col("epochs").alias("__epochs"), cut.alias("__cut"), F.col("rows").alias("__rows"))
    plan = plan.where("__epochs > 0 or __cut > 0")
    plan = scratch.keep(plan, "mix-plan").hint("merge")
    sized = docs.withColumn("__words", word_count(F.col(text_col)))
    rows = sized.join(plan, sized[id_col].eqNullSafe(plan["__id"]) & sized[source_col].eqNullSafe(plan["__source"]) & (sized["__words"] == plan["__size"]))
    if not plan.where("__rows > 1").isEmpty():
        many = _numbered(rows.where("__rows > 1"), ["__id", "__source", "__size"], scratch)
        many = many.withColumn("__cut", F.greatest(F.lit(0), F.least(F.col("__size"), F.col("__cut") - F.col("__nth") * F.col("__size")))).drop("__nth")
        rows = rows.where("__rows = 1").unionByName(many)
    words = F.filter(F.split(F.col(text_col), BLANKS + "+"), lambda w: F.length(w) > 0)
    cut_text = F.array_join(F.slice(words, F.lit(1), F.greatest(F.col("__cut"), F.lit(1)).cast("int")), " ")
    copies = F.flatten(
        F.array(
            F.when(F.col("__epochs") > 0, F.array_repeat(F.struct(F.lit(False).alias("partial")), F.col("__epochs").cast("int"))).otherwise(F.array().cast("array<struct<partial:boolean>>")),
            F.when(F.col("__cut") > 0, F.array(F.struct((F.col("__cut") < F.col("__size")).alias("partial")))).otherwise(F.array().cast("array<struct<partial:boolean>>")),
        )
    )
    out = rows.withColumn("__copy", F.explode(copies))
    out = out.withColumn(text_col, F.when(F.col("__copy.partial"), cut_text).otherwise(F.col(text_col)))
    return out.select(*docs.columns)


def op1_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contract query: the mix of all ``documents``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return mix_sources(docs).select("doc_id", "size", "source_size", "target", "taken")


ORACLE_OP1 = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         md5('mix-1:' || coalesce(doc_id::VARCHAR, '')) AS key
  FROM documents),
totals AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
ranked AS (
  SELECT source, source_size, 2 * source_size AS lim,
         [5, 2, 1][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3]::BIGINT AS weight
  FROM totals),
levels AS (
  SELECT *, (1.5::DOUBLE * (sum(source_size) OVER ())::DOUBLE
             - coalesce(sum(lim) OVER (ORDER BY lim / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE)
            / (sum(weight) OVER (ORDER BY lim / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::DOUBLE AS level
  FROM ranked),
water AS (SELECT level FROM levels WHERE level * weight <= lim ORDER BY lim / weight, source NULLS LAST LIMIT 1),
targets AS (SELECT source, source_size, least(lim::DOUBLE, coalesce((SELECT level FROM water), 'inf'::DOUBLE) * weight) AS target FROM levels),
placed AS (
  SELECT s.doc_id, s.size, t.source_size, t.target,
         coalesce(sum(s.size) OVER (PARTITION BY s.source ORDER BY s.key, s.doc_id, s.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS place,
         CASE WHEN t.source_size > 0 THEN floor(floor(t.target) / t.source_size)::BIGINT ELSE 0 END AS epochs
  FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
       (epochs * size + greatest(0, least(size, floor(target)::BIGINT - epochs * source_size - place)))::BIGINT AS taken
FROM placed
"""
