"""Canonical exact fingerprints, in SQL functions only.

A text's canonical form is its Unicode compatibility composition, lower case,
with every run of white space as one blank and none at the ends.  The
fingerprint is a wide (128-bit) xxhash of that form.  Equal hashes are not taken
on trust: the forms in a bucket of two or more are compared byte by byte by
grouping on (hash, form), combined before the shuffle, and a form that is not
its bucket's first gets a suffix of its own.

The composition is the ICU library's, which is part of the engine, called as a
SQL function; only texts outside ASCII need it.

The likeness of two fingerprints is 1 when they are equal and 0 otherwise: an
exact digest knows no nearness.

Next document: a document is known by a digest of its id and text.  Only these
keys are ordered, by range, whatever the ids are; a window inside each range
gives a key its follower, and only each range's last key looks up the head of
the next range.  The follower's key then fetches the few code points that an
edit needs, so whole texts cross the network once.

Nulls and ties: a null text is empty; null ids come first in the order; rows
that repeat an id are ordered by their key; rows that repeat id and text count
as one document in the order and get equal results.  An empty table gives an
empty result; a single document follows itself.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .scratch import Scratch

#: Bytes of keys up to which every task gets them; beyond, documents meet them in a merge join.
BROADCAST_BYTES = 32 << 20
KEY_BYTES = 32
_COMPOSE = "com.ibm.icu.text.Normalizer"


def canonical(text: Column) -> Column:
    """Compatibility composition, lower case, single blanks."""
    composed = F.when(F.octet_length(text) == F.char_length(text), text).otherwise(F.java_method(F.lit(_COMPOSE), F.lit("compose"), text, F.lit(True)))
    folded = F.lower(composed)
    # case folding may leave sequences that compose
    again = F.when(F.octet_length(folded) == F.char_length(folded), folded).otherwise(F.java_method(F.lit(_COMPOSE), F.lit("compose"), folded, F.lit(True)))
    return F.trim(F.regexp_replace(again, r"[\s\x0B\x{85}\x{A0}\x{2000}-\x{200A}\x{2028}\x{2029}\x{202F}\x{205F}\x{3000}\x{1680}]+", " "))


def wide_hash(form: Column) -> Column:
    """32 hex digits: two xxhashes of one text under two seeds."""
    part = lambda seed: F.lpad(F.lower(F.hex(F.xxhash64(F.lit(seed), form))), 16, "0")
    return F.concat(part("left"), part("right"))


def collisions(forms: DataFrame) -> DataFrame:
    """(hash, form_sha256, ordinal) of forms that share their hash with another form; ``forms`` has (hash, form)."""
    distinct = forms.groupBy("hash", "form").agg(F.count(F.lit(1)).alias("rows")).select("hash", F.sha2(F.col("form").cast("binary"), 256).alias("form_sha256"))
    several = distinct.groupBy("hash").agg(F.count(F.lit(1)).alias("forms")).where("forms > 1").select("hash")
    both = distinct.join(several, "hash", "left_semi")
    order = Window.partitionBy("hash").orderBy("form_sha256")
    return both.select("hash", "form_sha256", (F.row_number().over(order) - 1).alias("ordinal")).where("ordinal > 0")


def fingerprint_texts(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fingerprint) of every whole text, with equal buckets compared byte by byte."""
    form = docs.select(F.col(id_col).alias("doc_id"), canonical(F.coalesce(F.col(text_col).cast("string"), F.lit(""))).alias("form"))
    rows = form.select("doc_id", "form", wide_hash(F.col("form")).alias("hash"))
    odd = collisions(rows.select("hash", "form"))
    rows = rows.select("doc_id", "hash", F.sha2(F.col("form").cast("binary"), 256).alias("form_sha256"))
    return rows.join(odd, ["hash", "form_sha256"], "left").select("doc_id", _suffixed(F.col("hash"), F.col("ordinal")).alias("fingerprint"))


def _suffixed(h: Column, ordinal: Column) -> Column:
    return F.when(ordinal.isNull(), h).otherwise(F.concat(h, F.lit("-"), ordinal.cast("string")))


def likeness(a: Column, b: Column) -> Column:
    return F.when(a == b, F.lit(1.0)).otherwise(F.lit(0.0))


def _row_key(doc_id: Column, text: Column) -> Column:
    return F.unhex(F.sha2(F.concat(F.coalesce(doc_id.cast("string"), F.lit("")), F.lit("|"), text).cast("binary"), 256))


def with_next(keys: DataFrame, scratch: Scratch) -> DataFrame:
    """Distinct rows of (doc_id, key, ...) with ``next_key``, the key of the next document; the last one's is the first."""
    ranged = keys.repartitionByRange(F.col("doc_id").asc_nulls_first(), F.col("key")).withColumn("r", F.spark_partition_id())
    ranged = scratch.keep(ranged, "key-ranges")
    order = [F.col("doc_id").asc_nulls_first(), F.col("key")]
    # one row for each range
    heads = ranged.groupBy("r").agg(F.min(F.struct(F.col("doc_id").isNotNull(), "doc_id", "key")).alias("head")).select("r", F.col("head.key").alias("head"))
    ranges = Window.orderBy("r")
    everything = ranges.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    after = heads.select("r", F.coalesce(F.lead("head").over(ranges), F.first("head").over(everything)).alias("after"))
    led = ranged.withColumn("next_key", F.lead("key").over(Window.partitionBy("r").orderBy(*order)))
    return led.join(F.broadcast(after), "r").withColumn("next_key", F.coalesce("next_key", "after")).drop("r", "after")


def _edit(text: Column, head: Column) -> Column:
    """The text with its last quarter replaced by ``head``."""
    return F.concat(F.substring(text, F.lit(1), F.char_length(text) - F.floor(F.char_length(text) / 4).cast("int")), head)


def _only(docs: DataFrame, keys: DataFrame) -> DataFrame:
    """The (key, text) rows of some keys, one for each."""
    held = keys.count() * KEY_BYTES
    return docs.join(keys.hint("broadcast" if held <= BROADCAST_BYTES else "merge"), "key", "left_semi").dropDuplicates(["key"])


def _compared(docs: DataFrame, rows: DataFrame, scratch: Scratch) -> DataFrame:
    """``collisions`` of all forms, own and edited, whose hash occurs more than once."""
    own = rows.select("key", F.lit(None).cast("binary").alias("next_key"), F.lit(None).cast("int").alias("need"), F.col("h_own").alias("hash"))
    # an edit that leaves the text as it was has the form that is compared as its own
    edited = rows.where("not unchanged").select("key", "next_key", "need", F.col("h_changed").alias("hash"))
    every = own.unionAll(edited)
    again = every.groupBy("hash").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("hash")
    flagged = scratch.keep(every.join(again, "hash", "left_semi").distinct(), "print-flagged")
    keys = flagged.select("key").unionAll(flagged.where("next_key is not null").select("next_key")).distinct()
    texts = scratch.keep(_only(docs, scratch.keep(keys, "print-keys")), "print-texts")
    follower = texts.select(F.col("key").alias("next_key"), F.col("text").alias("follower"))
    pairs = flagged.join(texts, "key").join(follower, "next_key", "left")
    edit = F.when(F.col("next_key").isNull(), F.col("text")).otherwise(_edit(F.col("text"), F.substring("follower", F.lit(1), F.col("need"))))
    odd = scratch.keep(collisions(pairs.select("hash", canonical(edit).alias("form"))), "print-collisions")
    scratch.drop("print-flagged", "print-keys", "print-texts")
    return odd


def edited_texts(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next."""
    scratch = Scratch(docs.sparkSession)
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    docs = docs.withColumn("key", _row_key(F.col("doc_id"), F.col("text")))
    digest = lambda c: F.sha2(F.col(c).cast("binary"), 256)
    prints = docs.withColumn("form", canonical(F.col("text"))).select("doc_id", "key", F.char_length("text").alias("n"), wide_hash(F.col("form")).alias("h_own"), digest("form").alias("s_own"))
    keys = scratch.keep(with_next(scratch.keep(prints.distinct(), "print-hashes"), scratch), "print-next")
    scratch.drop("print-hashes", "key-ranges")
    after = keys.select(F.col("key").alias("next_key"), F.col("h_own").alias("h_after"), F.col("s_own").alias("s_after"))
    asked = keys.join(after, "next_key").withColumn("need", F.floor(F.col("n") / 4).cast("int"))
    texts = docs.select("key", "text")
    # the follower's first code points, on their way to the document before it
    heads = texts.join(asked.select("next_key", F.struct("key", "doc_id", "n", "need", "next_key", "h_own", "s_own", "h_after", "s_after").alias("to")), F.col("key") == F.col("next_key"))
    heads = heads.select("to.*", F.substring("text", F.lit(1), F.col("to.need")).alias("head")).dropDuplicates(["key"])
    both = texts.join(heads, "key").withColumn("edited", _edit(F.col("text"), F.col("head"))).withColumn("changed", canonical(F.col("edited")))
    rows = both.select(
        "key", "doc_id", F.col("n").cast("long").alias("n_chars"), "need", "next_key", digest("edited").alias("edited_sha256"), "h_own", "s_own", "h_after", "s_after",
        wide_hash(F.col("changed")).alias("h_changed"), digest("changed").alias("s_changed"), (F.col("edited") == F.col("text")).alias("unchanged"),
    )
    rows = scratch.keep(rows, "print-rows")
    scratch.drop("print-next")
    odd = _compared(texts, rows, scratch)
    out = rows
    for k in ("own", "after", "changed"):
        o = odd.select(F.col("hash").alias(f"h_{k}"), F.col("form_sha256").alias(f"s_{k}"), F.col("ordinal").alias(f"o_{k}"))
        out = out.join(o, [f"h_{k}", f"s_{k}"], "left").withColumn(f"f_{k}", _suffixed(F.col(f"h_{k}"), F.col(f"o_{k}")))
    return out.select(
        "doc_id", "n_chars", "edited_sha256", F.col("f_own").alias("fingerprint"), F.col("f_changed").alias("edited_fingerprint"),
        likeness(F.col("f_own"), F.col("f_changed")).alias("near_edited"), likeness(F.col("f_own"), F.col("f_after")).alias("near_next"),
    )


def op6_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contract query: fingerprints of all ``documents`` and of their edited texts."""
    return edited_texts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
