"""Near-duplicate documents by HyperMinHash sketches, banding and exact checks.

A document's set holds its distinct five-word shingles. Each of REPS independent
bucketings spreads the set over BUCKETS buckets; a register keeps, for the
smallest hash in its bucket, the count of leading zeros and MANTISSA bits after
the leading one (16 bits in all). Four registers make a band, held as one
64-bit number. Documents with equal sets are merged into one class first.

Pairs: in each band's bucket every class meets the bucket's smallest class, so a
bucket of k classes gives k-1 pairs, not k squared. Links are confirmed on the
full sets. Buckets whose classes are then not all in one component are taken up
again: there every class meets the classes of the other components, through
blocks of bounded size (see ``_cross_pairs``), compared in place by their registers. So no link is lost because the
bucket's smallest class happened not to be linked.

Nulls, empty texts and texts of blanks have an empty set and link with nothing.
Repeated rows of one doc_id count as copies of each other. Extra columns are
ignored. Empty tables give empty results.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from detour.llm.graph import connected_components
from detour.llm.store import Scratch
from detour.llm.textkernel import mix64, release_memory, shingle_sets, string_buffers

REPS, BUCKETS, MANTISSA, ROWS = 4, 32, 10, 4
BANDS = REPS * BUCKETS // ROWS
SEEDS = np.array([0x2545F4914F6CDD1D, 0x9FB21C651E98DF25, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9], np.uint64)
THRESHOLD = (75, 100)
BLOCK = 256
BITMAP = 25

GROUP = ("key", "kind", "lo", "hi")
SKETCH = "doc_id long, n_shingles long, d1 long, d2 long, bands array<long>"


def registers(sets: list[np.ndarray]) -> np.ndarray:
    """uint16 registers, one row of REPS * BUCKETS for each set; 0 marks an empty bucket."""
    n = len(sets)
    out = np.zeros((n, REPS * BUCKETS), np.uint16)
    if not n:
        return out
    sizes = np.fromiter((len(s) for s in sets), np.int64, n)
    flat = np.concatenate(sets)
    row = np.repeat(np.arange(n, dtype=np.int64) * BUCKETS, sizes)
    shift = np.uint64(64 - BUCKETS.bit_length() + 1)
    for r in range(REPS):
        x = mix64(flat ^ SEEDS[r])
        least = np.full(n * BUCKETS, np.iinfo(np.uint64).max, np.uint64)
        np.minimum.at(least, row + (x >> shift).astype(np.int64), x << np.uint64(BUCKETS.bit_length() - 1))
        filled = least != np.iinfo(np.uint64).max
        v = np.maximum(least, np.uint64(1 << MANTISSA))
        top = np.zeros(len(v), np.int64)
        w = v.copy()
        for step in (32, 16, 8, 4, 2, 1):
            big = w >> np.uint64(step) > 0
            top += step * big
            w = np.where(big, w >> np.uint64(step), w)
        frac = (v >> (top - MANTISSA).astype(np.uint64)) & np.uint64((1 << MANTISSA) - 1)
        code = ((64 - top) << MANTISSA) | frac.astype(np.int64)
        out[:, r * BUCKETS:(r + 1) * BUCKETS] = np.where(filled, code, 0).reshape(n, BUCKETS)
    return out


def collision_rate(n1, n2):
    """Expected share of agreeing non-empty registers of two disjoint sets.

    A bucket's minimum is about exponential with rate n / BUCKETS; two registers agree by
    chance if both minima fall into one cell of the mantissa grid of one octave."""
    a, b = np.asarray(n1, float) / BUCKETS, np.asarray(n2, float) / BUCKETS
    total = np.zeros(np.broadcast(a, b).shape)
    for zeros in range(40):
        at = 2.0 ** -(zeros + 1)
        width = at / (1 << MANTISSA)
        total = total + (1 << MANTISSA) * (a * width * np.exp(-a * at * 1.5)) * (b * width * np.exp(-b * at * 1.5))
    return np.minimum(total, 0.5)


def _sketch(batches):
    for batch in batches:
        ids = batch.column(0)
        data, off = string_buffers(batch.column(1))
        step = 512
        for lo in range(0, len(ids), step):
            hi = min(len(ids), lo + step)
            sets = shingle_sets(data[off[lo]: off[hi]], off[lo: hi + 1] - off[lo])
            regs = registers(sets)
            bands = np.ascontiguousarray(regs).view(np.int64)
            d1 = np.array([np.bitwise_xor.reduce(mix64(s)) if len(s) else 0 for s in sets], np.uint64).view(np.int64)
            d2 = np.array([np.add.reduce(mix64(s ^ SEEDS[0])) if len(s) else 0 for s in sets], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([
                ids.slice(lo, hi - lo), pa.array([len(s) for s in sets], pa.int64()), pa.array(d1), pa.array(d2),
                pa.ListArray.from_arrays(pa.array(np.arange(0, bands.size + 1, BANDS), pa.int32()), pa.array(bands.ravel())),
            ], names=["doc_id", "n_shingles", "d1", "d2", "bands"])
    release_memory()


def _floor() -> float:
    """Estimates below this can't belong to a link (five standard deviations)."""
    j = THRESHOLD[0] / THRESHOLD[1]
    return j - 5 * np.sqrt(j * (1 - j) / (REPS * BUCKETS))


def _regs(col: pa.Array) -> np.ndarray:
    return np.ascontiguousarray(col.flatten().to_numpy().reshape(-1, BANDS)).view(np.uint16)


def estimates(ra: np.ndarray, rb: np.ndarray, na: np.ndarray, nb: np.ndarray) -> np.ndarray:
    """Jaccard estimates of rows of registers, with agreements by chance taken out.

    Registers that are empty on both sides say nothing and are left out."""
    used = ((ra != 0) | (rb != 0)).sum(-1)
    same = ((ra == rb) & (ra != 0)).sum(-1) / np.maximum(used, 1)
    chance = collision_rate(na, nb)
    return np.where(used == 0, 1.0, np.maximum(0.0, (same - chance) / (1 - chance)))


def _likely(batches):
    """Pairs with both sketches in; pairs that may reach the threshold out."""
    for batch in batches:
        a, b, na, nb = (batch.column(k).to_numpy() for k in range(4))
        if not len(a):
            continue
        keep = _sizes_fit(na, nb)
        keep &= estimates(_regs(batch.column(4)), _regs(batch.column(5)), na, nb) >= _floor()
        yield pa.RecordBatch.from_arrays([pa.array(a[keep]), pa.array(b[keep])], names=["a", "b"])


def _sizes_fit(na, nb):
    return THRESHOLD[1] * np.minimum(na, nb) >= THRESHOLD[0] * np.maximum(na, nb)


def _verify(batches):
    """Pairs with both texts in; pairs whose full sets are alike enough out."""
    num, den = THRESHOLD
    memo: dict[int, np.ndarray] = {}
    for batch in batches:
        ids = [batch.column(k).to_pylist() for k in (0, 1)]
        bufs = [string_buffers(batch.column(k)) for k in (2, 3)]
        ok_a, ok_b = [], []
        for i in range(len(batch)):
            sets = []
            for side in (0, 1):
                key = ids[side][i]
                if key not in memo:
                    if len(memo) >= 64:
                        memo.clear()
                    data, off = bufs[side]
                    memo[key] = shingle_sets(data[off[i]: off[i + 1]], np.array([0, off[i + 1] - off[i]]))[0]
                sets.append(memo[key])
            both = len(np.intersect1d(sets[0], sets[1], assume_unique=True))
            if den * both >= num * (len(sets[0]) + len(sets[1]) - both):
                ok_a.append(ids[0][i])
                ok_b.append(ids[1][i])
        yield pa.RecordBatch.from_arrays([pa.array(ok_a, pa.int64()), pa.array(ok_b, pa.int64())], names=["a", "b"])
    release_memory()


def _partners(i: int, t: dict, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Rows that row i of a block may link with, best estimates first: of another component, of a size that
    fits, first met in this row's band, and with an estimate that doesn't rule a link out."""
    ids, comp, n, band, bands, regs = (t[k] for k in ("id", "component", "n", "band", "bands", "regs"))
    j = right if len(right) else left[ids[left] > ids[i]]
    j = j[(comp[j] != comp[i]) & _sizes_fit(n[i], n[j])]
    shared = (bands[j] == bands[i]) & (bands[i] != 0)
    j = j[(shared.argmax(1) == band[i]) & shared[:, band[i]]]
    if not len(j):
        return j
    est = estimates(regs[i][None, :], regs[j], n[i], n[j])
    likely = np.flatnonzero(est >= _floor())
    return j[likely[np.argsort(-est[likely], kind="stable")]]


def _block(t: pa.Table) -> tuple[dict, np.ndarray, np.ndarray]:
    """A group's columns as arrays, and the rows of its two sides."""
    cols = {k: t.column(k).to_numpy() for k in ("id", "component", "n", "band", "side")}
    cols["bands"] = np.ascontiguousarray(t.column("bands").combine_chunks().flatten().to_numpy().reshape(-1, BANDS))
    cols["regs"] = cols["bands"].view(np.uint16)
    return cols, np.flatnonzero(cols["side"] == 0), np.flatnonzero(cols["side"] == 1)


def _by_group(batches):
    """Whole groups (key, kind, lo, hi) of rows that come sorted by group; a group may span batches."""
    held = None
    for batch in batches:
        t = pa.Table.from_batches([batch])
        t = pa.concat_tables([held, t]) if held is not None else t
        if not len(t):
            continue
        k = np.stack([t.column(c).to_numpy().astype(np.int64) for c in GROUP])
        edges = [0, *(np.flatnonzero((k[:, 1:] != k[:, :-1]).any(0)) + 1).tolist()]
        yield from (t.slice(x, y - x) for x, y in zip(edges, edges[1:]))
        held = t.slice(edges[-1])
    if held is not None:
        yield held


def _with_partners(batches):
    """Groups in, without texts; their rows that have a partner in the group out."""
    for t in _by_group(batches):
        cols, left, right = _block(t)
        use = np.zeros(len(t), bool)
        for i in left.tolist():
            j = _partners(i, cols, left, right)
            use[j] = True
            use[i] |= len(j) > 0
        if use.any():
            yield from t.filter(pa.array(use)).combine_chunks().to_batches()
    release_memory()


def _blocks_met(batches):
    """Groups in, each one block of classes against another or against itself; confirmed links out.

    A pair is no longer looked at once its two components are known to be joined."""
    num, den = THRESHOLD

    def links(t: pa.Table):
        cols, left, right = _block(t)
        ids, comp = cols["id"], cols["component"]
        data, off = string_buffers(t.column("text"))
        sets: dict[int, np.ndarray] = {}

        def full(i: int) -> np.ndarray:
            if i not in sets:
                sets[i] = shingle_sets(data[off[i]: off[i + 1]], np.array([0, off[i + 1] - off[i]]))[0]
            return sets[i]

        joined: dict[int, int] = {}

        def root(x: int) -> int:
            while (up := joined.get(x, x)) != x:
                x = up
            return x

        for i in left.tolist():
            for x in _partners(i, cols, left, right).tolist():
                ci, cx = root(int(comp[i])), root(int(comp[x]))
                if ci == cx:
                    continue
                both = len(np.intersect1d(full(i), full(x), assume_unique=True))
                if den * both >= num * (len(full(i)) + len(full(x)) - both):
                    joined[max(ci, cx)] = min(ci, cx)
                    yield min(ids[i], ids[x]), max(ids[i], ids[x])

    for t in _by_group(batches):
        yield _pair_batch(list(links(t)))
    release_memory()


def _pair_batch(pairs: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([int(p[k]) for p in pairs], pa.int64()) for k in (0, 1)], names=["a", "b"])


def sketches(docs: DataFrame) -> DataFrame:
    """One row per document: set size, 128-bit digest of the set, and its bands."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(_sketch, SKETCH)


def _maybe_wanted(texts: DataFrame, ids: DataFrame) -> DataFrame:
    """Rows of ``texts`` whose doc_id may be in ``ids``: a bitmap of 2**BITMAP hash values, at most
    4 MB however many ids there are, spares most others the shuffle; a join then decides."""
    spot = lambda c: F.pmod(F.xxhash64(c), F.lit(1 << BITMAP))
    marks = ids.select(spot("doc_id").alias("v")).groupBy(F.bitmap_bucket_number("v").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("v")).alias("bits"))
    v = texts.withColumn("v", spot("doc_id"))
    v = v.withColumn("bucket", F.bitmap_bucket_number("v")).withColumn("at", F.bitmap_bit_position("v"))
    byte = F.conv(F.hex(F.expr("substring(bits, cast(at div 8 + 1 as int), 1)")), 16, 10).cast("int")
    bit = F.shiftright(byte, 0).bitwiseAND(F.expr("shiftleft(1, cast(at % 8 as int))"))
    return v.join(F.broadcast(marks), "bucket").where(bit != 0).select(*texts.columns)


def _confirm(pairs: DataFrame, texts: DataFrame, scratch: Scratch) -> DataFrame:
    """The pairs that are links, by their full sets."""
    ids = pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    wanted = scratch.write(_maybe_wanted(texts, ids))
    a = wanted.select(F.col("doc_id").alias("a"), F.col("text").alias("text_a"))
    b = wanted.select(F.col("doc_id").alias("b"), F.col("text").alias("text_b"))
    return pairs.join(a, "a").join(b, "b").select("a", "b", "text_a", "text_b").mapInArrow(_verify, "a long, b long").distinct()


def _cross_links(rows: DataFrame, reps: DataFrame, texts: DataFrame, scratch: Scratch) -> DataFrame:
    """Links of classes of one bucket that lie in different components.

    rows: (key, band, id, component). In each bucket the classes outside its most frequent
    component meet that component and each other. Both kinds are cut into salted blocks of about
    BLOCK classes, and a task holds two blocks at most. Blocks first meet by their registers alone; texts
    follow only for rows that have a partner, and only confirmed links leave the second meeting."""
    count = rows.groupBy("key", "component").agg(F.count("*").alias("c"))
    mixed = count.groupBy("key").agg(F.count("*").alias("parts"), F.sum("c").alias("members"), F.max("c").alias("largest"), F.max_by("component", F.struct("c", "component")).alias("main")).where("parts > 1")
    cut = rows.join(mixed.select("key", "members", "largest", "main"), "key")
    blocks = lambda c: F.ceil(c / F.lit(BLOCK)).cast("int")
    cut = cut.withColumn("is_main", F.col("component") == F.col("main")).withColumn("ms", blocks(F.col("largest"))).withColumn("ss", blocks(F.col("members") - F.col("largest")))
    cut = cut.withColumn("own", F.pmod(F.xxhash64("id"), F.when(F.col("is_main"), F.col("ms")).otherwise(F.col("ss"))).cast("int"))
    group = lambda kind, lo, hi, side: F.struct(F.lit(kind).alias("kind"), lo.alias("lo"), hi.alias("hi"), side.alias("side"))
    upto = lambda c: F.sequence(F.lit(0), F.col(c) - 1)
    own = F.col("own")
    as_main = F.transform(upto("ss"), lambda p: group(0, p, own, F.lit(1)))
    as_other = F.concat(F.transform(upto("ms"), lambda q: group(0, own, q, F.lit(0))), F.transform(upto("ss"), lambda q: group(1, F.least(own, q), F.greatest(own, q), F.when(own <= q, 0).otherwise(1))))
    cut = cut.withColumn("groups", F.when(F.col("is_main"), as_main).otherwise(as_other)).select("key", "band", "id", "component", "groups")
    side = reps.select(F.col("doc_id").alias("id"), F.col("n_shingles").alias("n"), "bands")
    met = cut.join(side, "id").select("key", "band", "id", "component", "n", "bands", F.inline("groups"))
    grouped = lambda df: df.repartition(*GROUP).sortWithinPartitions(*GROUP)
    near = scratch.write(grouped(met).mapInArrow(_with_partners, met.schema))
    wanted = _maybe_wanted(texts, near.select(F.col("id").alias("doc_id")).distinct()).withColumnRenamed("doc_id", "id")
    return grouped(near.join(wanted, "id")).mapInArrow(_blocks_met, "a long, b long").distinct()


def components(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every document.

    component_id is the smallest doc_id reachable over links of Jaccard >= 0.75."""
    spark: SparkSession = docs.sparkSession
    scratch = Scratch(spark, "neardup")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    sk = scratch.write(sketches(docs))
    # equal sets have equal bands, so any of a class's rows may give them
    reps = scratch.write(sk.where("n_shingles > 0").groupBy("n_shingles", "d1", "d2").agg(F.min("doc_id").alias("doc_id"), F.first("bands").alias("bands")))
    bands = reps.select(F.col("doc_id").alias("id"), F.posexplode("bands").alias("band", "value")).where("value <> 0").select(F.xxhash64("band", "value").alias("key"), "band", "id")
    low = bands.groupBy("key").agg(F.min("id").alias("a"), F.count("*").alias("members")).where("members > 1").select("key", "a")
    shared = scratch.write(bands.join(low, "key"))
    pairs = scratch.write(shared.where("a <> id").select("a", F.col("id").alias("b")).distinct())
    side = {x: reps.select(F.col("doc_id").alias(x), F.col("n_shingles").alias(f"n_{x}"), F.col("bands").alias(f"bands_{x}")) for x in "ab"}
    with_sketches = pairs.join(side["a"], "a").join(side["b"], "b").select("a", "b", "n_a", "n_b", "bands_a", "bands_b")
    likely = with_sketches.mapInArrow(_likely, "a long, b long")
    likely = scratch.write(likely)
    links = scratch.write(_confirm(likely, texts, scratch))
    comps = scratch.write(connected_components(links, scratch))
    labelled = shared.select("key", "band", "id").join(comps, "id", "left").select("key", "band", "id", F.coalesce("component", "id").alias("component"))
    more = scratch.write(_cross_links(labelled, reps, texts, scratch))
    comps = scratch.write(connected_components(more.union(links), scratch))
    by_class = reps.select("n_shingles", "d1", "d2", F.col("doc_id").alias("id")).join(comps, "id", "left").select("n_shingles", "d1", "d2", F.coalesce("component", "id").alias("class_component"))
    out = sk.select("doc_id", "n_shingles", "d1", "d2").join(by_class, ["n_shingles", "d1", "d2"], "left")
    comp = F.coalesce("class_component", "doc_id")
    return out.select("doc_id", "n_shingles", comp.alias("component_id"), (F.col("doc_id") == comp).alias("kept"))
