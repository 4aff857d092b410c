"""Licence scans by MinHash bands over overlapping windows, in DataFrame operations only.

Texts and templates are lower-cased runs of letters and digits. For each template length L there
are windows of L + s - 1 words every s words (s = L // 8, at least 1), so an occurrence lies whole in
some window and is at least 85% of its shingles. A window's MinHash signature (BANDS bands of ROWS hashes of
five-word shingles; a template of fewer words is one shingle of its own length) retrieves templates of its length
class. A window that holds just CONTAINMENT of a template has a Jaccard of at least 0.8 / (1.13 + 0.2) = 0.6 with it, so the
two meet in some band with probability 1 - (1 - 0.6**2)**24 > 0.9999. A candidate counts if the window
holds at least CONTAINMENT of the template's shingles, exactly. Templates that start alike are found beside each
other: a whole text also counts as its opening sentence.

Windows are only taken around anchor words. These are ANCHORS and, for every template given that would
not have so many shingles with an anchor that no window without one can reach CONTAINMENT, its longest
words until it has, so this loses nothing. A template without words is refused.

Null and empty texts, and texts shorter than every template, match nothing. A very long text is one row of words, and gives
windows only around its anchors. Ties between windows go to the first. Repeated rows of a doc_id count
as one document. Empty tables give empty results; extra columns are ignored.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from detour.llm.licence_texts import NOTICES, WHOLE

BANDS, ROWS, SHINGLE, CONTAINMENT = 24, 2, 5, 0.8
ANCHORS = (
    "license", "software", "binary", "permitted", "hereby", "granted", "licensed", "copyright", "permission", "redistribution",
    "redistributions", "warranty", "cc", "gnu", "creative", "spdx",
)

#: The registry: short notices, opening sentences and whole texts.
TEMPLATES = {**NOTICES, **WHOLE}


def words_of(text: str) -> list[str]:
    return re.findall(r"[a-z0-9]+", text.lower())


def anchors_of(templates: dict[str, str]) -> list[str]:
    """ANCHORS and what the templates need besides."""
    anchors = list(ANCHORS)
    for name, text in sorted(templates.items()):
        w = words_of(text)
        if not w:
            raise ValueError(f"template {name} has no words")
        size = min(SHINGLE, len(w))
        sh = [set(w[i: i + size]) for i in range(len(w) - size + 1)]
        more = iter(sorted(set(w) - set(anchors), key=lambda x: (-len(x), x)))
        while sum(not x & set(anchors) for x in sh) >= CONTAINMENT * len(sh):
            anchors.append(next(more))
    return anchors


def _words(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit("[a-z0-9]+"), F.lit(0))


def _shingles(words: Column, size: Column | int = SHINGLE) -> Column:
    n = F.size(words) - size + 1
    starts = F.when(n > 0, F.sequence(F.lit(1), F.greatest(n, F.lit(1)))).otherwise(F.array().cast("array<int>"))
    return F.transform(starts, lambda i: F.xxhash64(F.concat_ws(" ", F.slice(words, i, size))))


def _bands(shingles: Column) -> Column:
    low = lambda k: F.array_min(F.transform(shingles, lambda x: F.xxhash64(x, F.lit(k))))
    return F.array(*[F.xxhash64(F.lit(b), *[low(b * ROWS + r) for r in range(ROWS)]) for b in range(BANDS)])


def templates(spark: SparkSession, named: dict[str, str] | None = None) -> DataFrame:
    """(licence, length, t_shingles, bands): one row per template, so the registry bounds its size."""
    rows = [(k, v) for k, v in sorted((named or TEMPLATES).items())]
    t = spark.createDataFrame(rows, "licence string, t_text string").withColumn("_w", _words(F.col("t_text")))
    t = t.select("licence", F.size("_w").alias("length"), _shingles(F.col("_w"), F.least(F.size("_w"), F.lit(SHINGLE))).alias("t_shingles"))
    return t.withColumn("bands", _bands(F.col("t_shingles")))


def windows(docs: DataFrame, lengths: list[int], anchors: list[str] | tuple[str, ...] = ANCHORS) -> DataFrame:
    """(doc_id, length, start, shingles) of all windows around anchors."""
    sizes = sorted({min(n, SHINGLE) for n in lengths})
    anchored = docs.where(F.lower("text").rlike(rf"(?<![a-z0-9])(?:{'|'.join(anchors)})(?![a-z0-9])"))
    d = anchored.select("doc_id", _words(F.col("text")).alias("w")).where(F.size("w") >= sizes[0])
    d = d.select("doc_id", F.col("w"), *[_shingles(F.col("w"), k).alias(f"sh{k}") for k in sizes])
    where = F.filter(F.transform("w", lambda x, i: F.when(x.isin(*anchors), i)), lambda p: p.isNotNull())
    d = d.select("doc_id", *[f"sh{k}" for k in sizes], where.alias("at"))
    spans = F.array(*[F.struct(F.lit(n).alias("length"), F.lit(max(1, n // 8)).alias("step"), F.lit(min(n, SHINGLE)).alias("size")) for n in lengths])
    d = d.withColumn("span", F.explode(spans)).select("doc_id", *[f"sh{k}" for k in sizes], "at", "span.length", "span.step", "span.size")
    wide = F.col("length") + F.col("step") - 1
    # starts that are multiples of the step and whose window covers an anchor
    first = lambda p: F.ceil(F.greatest(p - wide + 1, F.lit(0)) / F.col("step")).cast("int")
    last = lambda p: F.floor(p / F.col("step")).cast("int")
    starts = F.array_distinct(F.flatten(F.transform("at", lambda p: F.sequence(F.least(first(p), last(p)), last(p)))))
    d = d.withColumn("k", F.explode(starts)).withColumn("start", F.col("k") * F.col("step"))
    sh = F.coalesce(*[F.when(F.col("size") == k, F.col(f"sh{k}")) for k in sizes])
    part = F.slice(sh, F.col("start") + 1, F.greatest(wide - F.col("size") + 1, F.lit(1)))
    return d.select("doc_id", "length", "start", part.alias("shingles")).where(F.size("shingles") > 0)


def scan(docs: DataFrame, named: dict[str, str] | None = None) -> DataFrame:
    """doc_id, licence, containment, first_word for every licence found in a document."""
    spark = docs.sparkSession
    anchors = anchors_of(named or TEMPLATES)
    reg = templates(spark, named)
    lengths = sorted({len(words_of(t)) for t in (named or TEMPLATES).values()})
    z = F.arrays_zip(F.sequence(F.lit(0), F.lit(BANDS - 1)).alias("b"), F.col("bands").alias("v"))
    probe = reg.select("licence", "length", "t_shingles", F.explode(z).alias("z"))
    probe = probe.select("licence", "length", "t_shingles", F.col("z.b").alias("band"), F.col("z.v").alias("value"))
    w = windows(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), lengths, anchors)
    w = w.withColumn("bands", _bands(F.col("shingles")))
    keyed = w.select("doc_id", "length", "start", "shingles", F.posexplode("bands").alias("band", "value"))
    met = keyed.join(F.broadcast(probe), ["length", "band", "value"])
    share = F.size(F.array_intersect("t_shingles", "shingles")) / F.size(F.array_distinct("t_shingles"))
    hits = met.select("doc_id", "licence", "start", share.alias("containment")).where(F.col("containment") >= CONTAINMENT)
    return hits.groupBy("doc_id", "licence").agg(F.max("containment").alias("containment"), F.min("start").cast("long").alias("first_word"))
