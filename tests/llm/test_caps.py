"""Inputs that earlier caps and switches dropped or broke, and tables of odd shape for every operator."""

import struct

import numpy as np
import pytest
from pyspark.sql import functions as F

from detour.llm import chat, jpeg, language, lattice, licences, media, mixing, neardup, packing, pii, toxicity

DOC = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, ids=None):
    rows = [(i if ids is None else ids[i], t, "en", "s", len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOC)


# ---- media ----------------------------------------------------------------------------------


def test_broken_streams_give_null_tensors(spark):
    rng = np.random.default_rng(2)
    whole = jpeg.encode_payload(rng.integers(0, 256, 640, dtype=np.uint8).tobytes())
    bad = [whole[:k] for k in range(0, len(whole), 7)]
    for k in range(0, len(whole), 3):
        b = bytearray(whole)
        b[k] ^= 1 << (k % 8)
        bad.append(bytes(b))
    at = whole.index(b"\xff\xc2") + 5
    huge = whole[:at] + struct.pack(">HH", 65535, 65535) + whole[at + 4:]
    flat = whole[:at] + struct.pack(">HH", 0, 8) + whole[at + 4:]
    df = spark.createDataFrame([(k, v) for k, v in enumerate([whole, huge, flat, *bad])], "id long, media binary")
    got = media.decode_images(df.withColumn("Height", F.lit("clash")).withColumn("rgb", F.lit(1))).orderBy("id").collect()
    assert got[0].rgb is not None and got[1].rgb is None and got[2].rgb is None
    assert all(r.rgb is None or len(r.rgb) == r.height * r.width * 3 for r in got)
    again = media.store(docs_of(spark, ["x"]).withColumn("media", F.lit("clash")), F.col("text").cast("binary"))
    assert again.columns.count("media") == 1 and again.first().media[:2] == b"\xff\xd8"


class _Bits:
    def __init__(self):
        self.bits = []

    def put(self, value, size):
        self.bits += [(value >> k) & 1 for k in reversed(range(size))]

    def segment(self):
        bits = self.bits + [1] * (-len(self.bits) % 8)
        return np.packbits(np.array(bits, np.uint8)).tobytes().replace(b"\xff", b"\xff\x00")


def _marker(kind, body):
    return bytes([0xFF, kind]) + struct.pack(">H", len(body) + 2) + body


def _flat_table(kind, symbols):
    """Codes of eight bits for all symbols, in order."""
    return _marker(0xC4, bytes([kind]) + bytes([0] * 7 + [len(symbols)] + [0] * 8) + bytes(symbols))


def progressive_stream(blocks, comps, width, height):
    """A sparse progressive stream: interleaved DC in two scans, and per component one first AC scan and
    one refinement, both with zero runs and runs of empty blocks. blocks: {component: (rows, cols, 64) in zigzag order}."""
    dc, ac = list(range(12)), [r << 4 | s for r in range(16) for s in (range(0, 11) if r else range(0, 11))]
    dc_code, ac_code = {s: k for k, s in enumerate(dc)}, {s: k for k, s in enumerate(ac)}
    out = b"\xff\xd8" + _marker(0xDB, bytes([0]) + bytes([1] * 64))
    frame = struct.pack(">BHHB", 8, height, width, len(comps)) + b"".join(bytes([i, h << 4 | v, 0]) for i, h, v in comps)
    out += _marker(0xC2, frame) + _flat_table(0x00, dc) + _flat_table(0x10, ac)
    hmax, vmax = max(h for _, h, _ in comps), max(v for *_, v in comps)
    mw, mh = -(-width // (8 * hmax)), -(-height // (8 * vmax))

    def size_of(v):
        return abs(v).bit_length()

    def extra(v, s):
        return v if v >= 0 else v + (1 << s) - 1

    # DC, first with one bit left out
    for refine in (False, True):
        w, last = _Bits(), {i: 0 for i, *_ in comps}
        for my in range(mh):
            for mx in range(mw):
                for i, h, v in comps:
                    for y in range(v):
                        for x in range(h):
                            value = int(blocks[i][my * v + y, mx * h + x, 0])
                            if refine:
                                w.put(value & 1, 1)
                            else:
                                d = (value >> 1) - last[i]
                                last[i] = value >> 1
                                s = size_of(d)
                                w.put(dc_code[s], 8)
                                w.put(extra(d, s), s)
        head = bytes([len(comps)]) + b"".join(bytes([i, 0]) for i, *_ in comps)
        out += _marker(0xDA, head + bytes([0, 0, 0x10 if refine else 0x01])) + (w.segment())
    for i, h, v in comps:
        own_w, own_h = -(-(-(-width * h // hmax)) // 8), -(-(-(-height * v // vmax)) // 8)
        mine = [blocks[i][y, x].astype(int) for y in range(own_h) for x in range(own_w)]
        coarse = [np.sign(b) * (abs(b) >> 1) for b in mine]
        w, run = _Bits(), 0

        def flush(pending=()):
            nonlocal run
            if run:
                n = run.bit_length() - 1
                w.put(ac_code[n << 4], 8)
                w.put(run - (1 << n), n)
                for bit in pending:
                    w.put(bit, 1)
            run = 0

        for b in coarse:
            zeros = 0
            for k in range(1, 64):
                if b[k] == 0:
                    zeros += 1
                    continue
                flush()
                while zeros > 15:
                    w.put(ac_code[0xF0], 8)
                    zeros -= 16
                s = size_of(int(b[k]))
                w.put(ac_code[zeros << 4 | s], 8)
                w.put(extra(int(b[k]), s), s)
                zeros = 0
            if zeros:
                run += 1
        flush()
        out += _marker(0xDA, bytes([1, i, 0, 1, 63, 0x01])) + w.segment()
        # refinement: known coefficients get a bit each, new ones are 1 or -1
        w, run, held = _Bits(), 0, []
        for b, c in zip(mine, coarse):
            fresh = [k for k in range(1, 64) if c[k] == 0 and abs(b[k]) == 1]
            last_new = fresh[-1] if fresh else 0
            zeros, bits = 0, []
            for k in range(1, 64):
                if k > last_new:
                    break
                if c[k]:
                    bits.append(int(abs(b[k]) & 1))
                    continue
                if k not in fresh:
                    zeros += 1
                    if zeros == 16:
                        flush(held)
                        held = []
                        w.put(ac_code[0xF0], 8)
                        for bit in bits:
                            w.put(bit, 1)
                        zeros, bits = 0, []
                    continue
                flush(held)
                held = []
                w.put(ac_code[zeros << 4 | 1], 8)
                w.put(1 if b[k] > 0 else 0, 1)
                for bit in bits:
                    w.put(bit, 1)
                zeros, bits = 0, []
            if last_new < 63:
                run += 1
                held += bits + [int(abs(b[k]) & 1) for k in range(last_new + 1, 64) if c[k]]
        flush(held)
        out += _marker(0xDA, bytes([1, i, 0, 1, 63, 0x10])) + w.segment()
    return out + b"\xff\xd9"


@pytest.mark.parametrize("comps,width,height", [([(1, 1, 1)], 21, 13), ([(1, 2, 2), (2, 1, 1), (3, 1, 1)], 37, 29), ([(1, 2, 1), (2, 1, 1), (3, 1, 1)], 8, 40)])
def test_sparse_progressive_streams(comps, width, height):
    rng = np.random.default_rng(width)
    hmax, vmax = max(h for _, h, _ in comps), max(v for *_, v in comps)
    mw, mh = -(-width // (8 * hmax)), -(-height // (8 * vmax))
    blocks = {}
    for i, h, v in comps:
        b = rng.integers(-9, 10, (mh * v, mw * h, 64)) * (rng.random((mh * v, mw * h, 64)) < rng.choice([0.0, 0.03, 0.3], (mh * v, mw * h, 1)))
        b[..., 0] = rng.integers(-200, 200, b.shape[:2])
        own_w, own_h = -(-(-(-width * h // hmax)) // 8), -(-(-(-height * v // vmax)) // 8)
        b[own_h:, :, 1:] = 0
        b[:, own_w:, 1:] = 0
        blocks[i] = b
    d = jpeg.Decoder(progressive_stream(blocks, comps, width, height))
    for c in d.components:
        assert (c.coef[:, jpeg.ZIGZAG].reshape(blocks[c.ident].shape) == blocks[c.ident]).all()
    assert d.rgb().shape == (height, width, 3)


# ---- language -------------------------------------------------------------------------------


def test_only_letters_give_a_language():
    model = language.fit(["the and of with thing"] * 5 + ["der die und nicht"] * 5, ["en"] * 5 + ["de"] * 5)
    texts = ["\U0001F3F4\U000E0067\U000E0062\U000E007F", "\U0001D7CE\U0001D7CF", "\U000E0100", "\U0001F600 12", "\U000FFFFD", "the \U0001F600 and"]
    names, scores, _ = language.predict(model, texts)
    assert names == ["und"] * 5 + ["en"] and scores[:5] == [0.0] * 5


def test_samples_are_bounded_by_rows(spark):
    same = spark.createDataFrame([(7, f"the and of {k}", "en") for k in range(3000)] + [(8, "der die und", "de")] * 3000, "doc_id long, text string, lang string")
    assert set(language.train(same, 100).langs) <= {"en", "de"}
    labels = spark.createDataFrame([(k, k % 2) for k in range(20)], "doc_id long, toxic int")
    docs = spark.createDataFrame([(k % 20, f"plain words {k}") for k in range(4000)], "doc_id long, text string")
    got = toxicity.train(docs, labels, sample=10)
    assert 0 <= got.score("plain words") <= 1


# ---- mixing ---------------------------------------------------------------------------------


def test_salts_grow_with_the_table():
    assert [mixing._salts(n) for n in (0, 1, 2048, 2049, 10**6, 10**8, 10**10)] == [1, 1, 1, 2, 64, 100, 10_000]


def test_documents_without_ids_are_spread(spark):
    rows = [(None, " ".join("w" * 1 for _ in range(20)) + f" x{k}", "a") for k in range(9000)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    assert df.select(F.pmod(mixing._digest(mixing.salt_key(df)), F.lit(mixing._salts(9000)))).distinct().count() == mixing._salts(9000) > 1
    out = mixing.taken(df).toPandas()
    assert len(out) == 9000 and abs(out.taken.sum() - out.target.iloc[0]) <= 2 * 21


# ---- lattice --------------------------------------------------------------------------------


def test_double_vectors_keep_their_precision(spark):
    base = np.zeros(64)
    base[0] = 1.0
    edge = base * 0.95
    edge[1] = np.sqrt(1 - 0.95**2)
    under = edge.copy()
    under[0] -= 1e-11
    rows = [(1, base.tolist()), (2, (edge * (1 + 1e-15)).tolist()), (4, base.tolist())]
    got = {r.vec_id: r.n_links for r in lattice.links(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    unit = edge / np.sqrt((edge * edge).sum())
    assert got[1] == got[4] == (2 if unit[0] >= 0.95 else 1)
    rows = [(1, base.tolist()), (2, under.tolist())]
    got = {r.vec_id: r.n_links for r in lattice.links(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    assert got == {1: 0, 2: 0}


# ---- every operator -------------------------------------------------------------------------


def test_empty_tables(spark):
    none = docs_of(spark, ["x"]).where("false")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    vectors = spark.createDataFrame([], "vec_id long, embedding array<float>")
    turns = spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    assert toxicity.classify(none, labels).count() == 0 and chat.render(turns).count() == 0
    assert neardup.components(none).count() == 0 and mixing.taken(none).count() == 0
    assert media.digest(none).count() == 0 and pii.replace(none, "k").count() == 0
    assert licences.scan(none).count() == 0 and language.classify(none).count() == 0
    assert lattice.links(vectors).count() == 0


def test_long_repeated_and_clashing(spark):
    long = "plain words of some length " * 20_000
    df = docs_of(spark, [long, long, "a b", None, "a b", ""], [5, 5, 6, None, 6, 9])
    for name in ("score", "held_out", "predicted", "spans", "toxicity_score", "component_id", "kept", "feature", "licence", "n_shingles"):
        df = df.withColumn(name, F.lit("clash"))
    labels = spark.createDataFrame([(6, 1, 0), (9, 1, 0), (5, 0, 1)], "doc_id long, quality int, toxic int")
    assert toxicity.classify(df, labels).count() == 6
    kept = toxicity.score(df, toxicity.train(df, labels))
    assert kept.columns.count("toxicity_score") == 1 and kept.count() == 6
    assert language.classify(df).count() == 6
    assert media.digest(df).where("n_bytes > 500000").count() == 2
    assert licences.scan(df).count() == 0
    got = neardup.components(df).collect()
    assert len(got) == 6 and {r.component_id for r in got if r.doc_id == 5} == {5}
    vectors = spark.createDataFrame([(1, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [2.0, 0.0]), (None, [1.0, 0.0])], "vec_id long, embedding array<float>")
    links = lattice.links(vectors.withColumn("h1", F.lit("clash")).withColumn("id", F.lit("clash"))).collect()
    assert len(links) == 4 and {r.component_id for r in links if r.vec_id in (1, 2)} == {1}
