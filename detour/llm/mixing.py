"""Mixing sources to target weights by systematic sampling, in DataFrame operations only.

Targets: sources in code-point order (null last) weigh 5, 2, 1, 5, 2, 1, ... and share
``share`` times all words; no target passes ``cap`` times its source's words, and what that
frees goes to the others by weight. The fixpoint is found in closed form: sources in order of
words / weight are capped from the front, as long as the level of the rest exceeds them.

Copies: a source's documents all expect target / words copies. In an order that runs from
long to short documents, document k takes the integer boundaries that the running sum
k * rate + offset crosses, with one offset in [0, 1) per source, drawn from a seeded hash of
its name; so copies are floor or ceiling of the rate (at most ``cap``), the sum of any prefix is within one
of its expectation, and reruns agree.

The rank of a document is found in two steps, so no task sorts a source: counts per (source,
length class, salt) give each such cell's start, and documents are ranked inside their cell. The salts
grow with the table. The table of sources, one row each, is what a single task sees as a whole.

Null and blank texts have size 0 and take 0 words. A null source is a source of its own. Very long texts are of a
length class of their own. Repeated rows are separate documents that share an id; documents without an id are
dealt by their texts. Ties in length go by doc_id. A source without words has target 0.
Empty tables give empty results. Extra columns are kept by ``mix``, but for the added names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from detour.llm.store import Scratch

WEIGHTS = (5, 2, 1)
SHARE, CAP = 1.5, 2.0
#: Documents a cell holds on the mean in small tables, and at most (on the mean over a length class) in all others.
CELL, FULL_CELL = 2048, 1_000_000
FEW_SALTS = 64
WORD = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def _digest(text: Column) -> Column:
    """28 bits of a digest, in every SQL engine alike."""
    return F.conv(F.substring(F.md5(F.coalesce(text, F.lit(""))), 1, 7), 16, 10).cast("long")


def targets(sizes: DataFrame) -> DataFrame:
    """(source, source_size, target) for a table (source, source_size)."""
    ranked = sizes.withColumn("rank", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in WEIGHTS]), (F.col("rank") % len(WEIGHTS) + 1).cast("int"))
    w = Window.orderBy((F.col("source_size") / F.col("weight")).asc(), F.col("rank"))
    before = w.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.orderBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    x = ranked.withColumn("weight", weight)
    x = x.withColumn("all_size", F.sum("source_size").over(everything)).withColumn("all_weight", F.sum("weight").over(everything))
    x = x.withColumn("capped_size", F.coalesce(F.sum("source_size").over(before), F.lit(0))).withColumn("free_weight", F.col("all_weight") - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
    # the level if all sources before this one are capped; the first that stays below its cap sets it
    x = x.withColumn("level", (F.col("all_size") * SHARE - F.col("capped_size") * CAP) / F.col("free_weight"))
    below = F.col("level") * F.col("weight") <= F.col("source_size") * CAP
    x = x.withColumn("set_at", F.min(F.when(below, F.struct(F.row_number().over(w).alias("at"), "level"))).over(everything))
    target = F.least(F.col("source_size") * CAP, F.coalesce(F.col("set_at.level") * F.col("weight"), F.col("source_size") * CAP))
    return x.select("source", "source_size", target.alias("target"))


def _salts(n_docs: int) -> int:
    """Parts of a source's length class: one for each CELL documents up to FEW_SALTS, then one for each FULL_CELL."""
    return max(1, min(FEW_SALTS, -(-n_docs // CELL)), -(-n_docs // FULL_CELL))


def salt_key(docs: DataFrame) -> Column:
    """What a document is dealt by within its length class: its id, or a digest of its text if it has none."""
    text = F.coalesce(F.col("text").cast("string"), F.lit("")) if "text" in docs.columns else F.lit("")
    return F.coalesce(F.col("doc_id").cast("string"), F.md5(text))


def copies(docs: DataFrame, sizes: Column | None = None, seed: int = 17, key: Column | None = None) -> DataFrame:
    """docs with size, source_size, target and copies added."""
    salts = _salts(docs.count())
    keep = [c for c in docs.columns if c.lower() not in ("size", "source_size", "target", "copies")]
    key = salt_key(docs) if key is None else key
    d = docs.select(*keep, (word_count(F.col("text")) if sizes is None else sizes).alias("size"), (_digest(key) % salts).cast("int").alias("_salt"))
    # a quarter of an octave of size; long documents come first
    bits = F.length(F.bin("size"))
    quarter = F.expr("shiftright(size * 4, cast(length(bin(size)) - 1 as int))")
    d = d.withColumn("_class", F.when(F.col("size") > 0, -(bits * 4 + quarter)).otherwise(0).cast("int"))
    cells = d.groupBy("source", "_class", "_salt").agg(F.count("*").alias("n"), F.sum("size").alias("words"))
    tgt = targets(cells.groupBy("source").agg(F.sum("words").alias("source_size")))
    # a cell starts behind the classes of longer documents and behind the salts before its own
    before = lambda n, w: F.coalesce(F.sum(n).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    classes = cells.groupBy("source", "_class").agg(F.sum("n").alias("n"))
    ahead = classes.select(F.col("source").alias("_cs"), F.col("_class").alias("_cc"), before("n", Window.partitionBy("source").orderBy("_class")).alias("_ahead"))
    inner = cells.select("source", "_class", "_salt", before("n", Window.partitionBy("source", "_class").orderBy("_salt")).alias("_inner"))
    starts = inner.join(ahead, F.col("source").eqNullSafe(F.col("_cs")) & (F.col("_class") == F.col("_cc")))
    starts = starts.select("source", "_class", "_salt", (F.col("_ahead") + F.col("_inner")).alias("_start"))
    starts = starts.withColumnRenamed("source", "_s")
    placed = starts.join(tgt.withColumnRenamed("source", "_t"), F.col("_s").eqNullSafe(F.col("_t"))).drop("_t").select(F.col("_s"), F.col("_class").alias("_c"), F.col("_salt").alias("_a"), "_start", "source_size", "target")
    within = Window.partitionBy("source", "_class", "_salt").orderBy(F.col("size").desc(), "doc_id")
    ranked = d.withColumn("_rank", F.row_number().over(within))
    x = ranked.join(placed, F.col("source").eqNullSafe(F.col("_s")) & (F.col("_class") == F.col("_c")) & (F.col("_salt") == F.col("_a")))
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    offset = _digest(F.coalesce(F.concat(F.lit(f"{seed}:"), F.col("source")), F.lit(f"{seed}"))) / float(1 << 28)
    at = F.col("_start") + F.col("_rank")
    crossed = F.floor(at * rate + offset) - F.floor((at - 1) * rate + offset)
    return x.select(*keep, "size", "source_size", "target", F.least(crossed, F.lit(int(CAP))).cast("long").alias("copies"))


def mix(docs: DataFrame, seed: int = 17) -> DataFrame:
    """docs, each row once for each copy the mix takes."""
    keep = docs.columns
    x = copies(docs, seed=seed).where("copies > 0")
    return x.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).select(*keep)


def taken(docs: DataFrame, seed: int = 17) -> DataFrame:
    """doc_id, size, source_size, target, taken for every document. Words are counted once, into a table of a row for each document."""
    counted = docs.select("doc_id", "source", word_count(F.col("text")).alias("words"), salt_key(docs).alias("salt_key"))
    x = copies(Scratch(docs.sparkSession, "mixing").write(counted), F.col("words"), seed, F.col("salt_key"))
    return x.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))
