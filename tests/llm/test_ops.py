"""The training-data operators against brute force, round trips and odd inputs."""

import collections
import hashlib
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from detour.llm import chat, jpeg, language, lattice, licences, media, mixing, neardup, packing, pii, queries, toxicity
from detour.llm.graph import connected_components
from detour.llm.store import Scratch

DOC = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, source="s"):
    return spark.createDataFrame([(i, t, "en", source, len(t or "")) for i, t in enumerate(texts)], DOC)


def words(text):
    return tuple(w.lower() for w in (text or "").encode().split())


def shingles(text):
    w = words(text)
    return {w[i: i + 5] for i in range(len(w) - 4)} if len(w) >= 5 else {w} if w else set()


def brute_components(rows):
    sets = {i: shingles(t) for i, t in rows}
    where = collections.defaultdict(set)
    for i, s in sets.items():
        for x in s:
            where[x].add(i)
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, s in sets.items():
        count = collections.Counter(j for x in s for j in where[x] if j < i)
        for j, c in count.items():
            if 100 * c >= 75 * (len(s) + len(sets[j]) - c):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), find(i)) for i in sets}


def sf_rows(spark, sf):
    return [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]


def test_neardup_equals_brute_force(spark, sf):
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in queries.op4_minhash_neardup(spark, sf).collect()}
    assert got == brute_components(sf_rows(spark, sf))


def test_neardup_chains_short_texts_and_odd_inputs(spark):
    base = " ".join(f"w{k}" for k in range(60))
    chain = [" ".join(f"w{k}" for k in range(6 * j, 60 + 6 * j)) for j in range(8)]
    texts = [None, "", "  \t ", "A b", "a B\n", "a b c", "a b c d e", "a b c d e f g h i j", "a b c d e f g h i", base, base.upper(), *chain, "x " * 3000, "é É"]
    rows = list(enumerate(texts))
    df = docs_of(spark, texts).withColumn("d1", F.lit("clash")).withColumn("bands", F.lit(1))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.components(df).collect()}
    assert got == brute_components(rows)
    assert neardup.components(df.where("false")).count() == 0


def test_registers_estimate_jaccard():
    rng = np.random.default_rng(1)
    for j in (0.2, 0.5, 0.8):
        n = 3000
        both = rng.integers(0, 2**63, int(2 * n * j / (1 + j))).astype(np.uint64)
        own = [np.unique(np.concatenate([both, rng.integers(0, 2**63, n - len(both)).astype(np.uint64)])) for _ in range(2)]
        r = neardup.registers(own)
        est = float(neardup.estimates(r[:1], r[1:], np.array([n]), np.array([n]))[0])
        assert abs(est - j) < 0.17


def test_components_of_long_chains(spark):
    edges = spark.createDataFrame([(k, k + 1) for k in range(40)] + [(100, 100), (200, 201)], "a long, b long")
    got = {r.id: r.component for r in connected_components(edges, Scratch(spark, "t")).collect()}
    assert got == {**{k: 0 for k in range(41)}, 200: 200, 201: 200}


def test_packing_round_trip(spark, sf):
    from detour import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    odd = [(10**6, None), (10**6 + 1, ""), (10**6 + 2, "I'm <|endoftext|> a\x85b\x1cc İstanbul ΑΣ café"), (10**6 + 3, "word " * 9000)]
    rows = sf_rows(spark, sf) + odd
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("length", F.lit("clash"))
    out = packing.pack(df, _tokenizer_assets.path("word_bpe_49k.json")).toPandas()
    ids = {i: [*e.ids, 2] for (i, _), e in zip(rows, tok.encode_batch([t or "" for _, t in rows], add_special_tokens=False))}
    assert out.groupby("doc_id").length.sum().to_dict() == {i: len(v) for i, v in ids.items()}
    for x in out.itertuples():
        part = ids[x.doc_id][x.start: x.start + x.length]
        assert x.doc_tokens == len(ids[x.doc_id]) and zlib.crc32(np.array(part, "<u4").tobytes()) == x.ids_crc32
    s = out.sort_values(["sequence_id", "offset"])
    assert ((s.groupby("sequence_id").length.cumsum() - s.length) == s.offset).all()
    full = out.groupby("sequence_id").length.sum()
    assert full.max() <= 4096 and full.sum() / (4096 * len(full)) > 0.97
    assert packing.pack(df.where("false"), _tokenizer_assets.path("word_bpe_49k.json")).count() == 0


def test_first_fit_decreasing_is_first_fit():
    rng = np.random.default_rng(0)
    lengths = rng.integers(1, 100, 300)
    bins, offsets = packing.first_fit_decreasing(lengths, 100)
    free = []
    for k in np.argsort(-lengths, kind="stable"):
        b = next((i for i, f in enumerate(free) if f >= lengths[k]), None)
        if b is None:
            free.append(100)
            b = len(free) - 1
        assert (bins[k], offsets[k]) == (b, 100 - free[b])
        free[b] -= lengths[k]


def test_mixing_targets_and_copies(spark, sf):
    r = queries.op5_mixing(spark, sf).toPandas()
    d = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "source").toPandas()
    m = r.merge(d, on="doc_id")
    assert (r.taken <= 2 * r["size"]).all()
    per = m.groupby("source").agg(size=("size", "sum"), target=("target", "first"), taken=("taken", "sum"), most=("size", "max"))
    assert per.target.sum() == pytest.approx(1.5 * per["size"].sum()) and (per.target <= 2 * per["size"] + 1e-9).all()
    assert ((per.taken - per.target).abs() <= per.most + 1).all()
    again = queries.op5_mixing(spark, sf).toPandas()
    assert r.sort_values("doc_id").reset_index(drop=True).equals(again.sort_values("doc_id").reset_index(drop=True))


def test_mixing_odd_inputs(spark):
    df = spark.createDataFrame([(1, "a b", None), (1, "a b", None), (2, None, "x"), (3, "", "x"), (4, "c " * 50, "y")], "doc_id long, text string, source string").withColumn("target", F.lit("clash"))
    out = mixing.taken(df).collect()
    assert len(out) == 5 and all(r.taken == 0 for r in out if r.doc_id in (2, 3))
    assert mixing.taken(df.where("false")).count() == 0 and mixing.mix(df).columns == df.columns


def test_toxicity_restores_and_scores(spark, sf):
    r = queries.op2_toxicity(spark, sf).toPandas()
    assert len(r) == 200 and r.score.between(0, 1).all() and ((r.score >= 0.3).astype(int) == r.predicted).all()
    big = sf.replace("sf0.001", "sf0.1")
    rows = spark.read.parquet(f"{big}/documents.parquet").join(spark.read.parquet(f"{big}/labels.parquet"), "doc_id").select("doc_id", "text", "toxic").orderBy("doc_id").collect()
    split = lambda r: zlib.crc32(str(r.doc_id).encode()) % 4 == 2
    s = toxicity.fit([r.text for r in rows if not split(r)], [r.toxic for r in rows if not split(r)])
    held = [r for r in rows if split(r)]
    hit = np.array([s.score(r.text) >= 0.3 for r in held])
    y = np.array([r.toxic for r in held]) == 1
    assert hit[y].mean() > 0.9 and hit[~y].mean() < 0.01
    for t in ("what an 1d10t", "m0r0n!", "you i d i o t there", "sc*m", "tr@sh", "st.u.p.i.d", "iiidiooot", "$tupid"):
        assert s.score(t) >= 0.3, t
    assert s.score(None) == s.score("") < 0.3


def test_toxicity_without_labels(spark):
    df = docs_of(spark, ["a", None])
    none = spark.createDataFrame([(None, None, None), (5, 1, None)], "doc_id long, quality int, toxic int")
    assert [r.score for r in toxicity.classify(df, none).collect()] == [0.0, 0.0]
    assert toxicity.classify(df.where("false"), none).count() == 0


def test_language_held_out_and_spans(spark, sf):
    big = sf.replace("sf0.001", "sf0.01")
    d = spark.read.parquet(f"{big}/documents.parquet")
    r = queries.op9_language(spark, big).join(d.select("doc_id", "lang"), "doc_id").where("held_out").toPandas()
    assert (r.lang == r.lang_pred).mean() > 0.97
    model = language.train(d)
    names, scores, spans = language.predict(model, [None, "", "12 %", "the and of with thing and the of. der die und nicht ein der und die keit der die und"])
    assert names[:3] == ["und"] * 3 and scores[:3] == [0.0] * 3
    assert [s[2] for s in spans[3]] == ["en", "de"]


def test_viterbi_is_optimal_and_the_shortcut_exact():
    rng = np.random.default_rng(0)
    for _ in range(30):
        s = -rng.exponential(3, (8, 3))
        s -= s.max(1, keepdims=True)
        path = language.viterbi(s, 4.0)
        value = lambda p: s[np.arange(8), p].sum() - 4.0 * (np.diff(p) != 0).sum()
        best = max(value(np.array(p)) for p in np.ndindex(*([3] * 8)))
        assert value(path) == pytest.approx(best)
        first = np.array([0, 8])
        if not language._may_switch(s - s[:, [int(s.sum(0).argmax())]], first, 4.0):
            assert value(np.full(8, s.sum(0).argmax())) == pytest.approx(best)


def test_media_round_trip(spark):
    texts = [None, "", "é" * 100, "x" * 64, "long text " * 3000, None]
    got = {r.doc_id: r for r in media.digest(docs_of(spark, texts)).collect()}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        p = media.padded(raw)
        r = got[i]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
    assert got[0].media_sha256 == got[1].media_sha256 == got[5].media_sha256
    df = media.decode_images(media.store(docs_of(spark, ["abc"]), F.col("text").cast("binary")))
    r = df.first()
    assert len(r.rgb) == r.height * r.width * 3
    assert media.decode_images(spark.createDataFrame([(b"no image",), (None,)], "media binary")).where("rgb is null").count() == 2


def test_jpeg_general_decoder_agrees(monkeypatch):
    rng = np.random.default_rng(0)
    for n in (64, 640, 64 * 700):
        p = rng.integers(0, 256, n, dtype=np.uint8).tobytes()
        e = jpeg.encode_payload(p)
        fast = jpeg.Decoder(e)
        with monkeypatch.context() as m:
            m.setattr(jpeg.Decoder, "_regular", lambda *a: False)
            slow = jpeg.Decoder(e)
        assert jpeg.payload_of(fast) == p and all((a.coef == b.coef).all() for a, b in zip(fast.components, slow.components))


def test_idct_is_the_inverse_of_the_cosine_transform():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(5, 64)).astype(np.float32)
    assert np.allclose((x @ jpeg.IDCT.T) @ jpeg.IDCT, x, atol=1e-4)


def luhn(d):
    return sum(sum(divmod(2 * int(c), 10)) if k % 2 else int(c) for k, c in enumerate(reversed(d))) % 10 == 0


def test_pii_keeps_formats_and_links(spark):
    text = "pay 4111 1111 1111 1111 or 4111111111111111, not 4111111111111112; Ann.Lee7@mail.example.com +1 (017) 555-7713 from 97.51.17.173 on 2024-02-29, 02/29/2024; 123-45-6789 DE89 3704 0044 0532 0130 00"
    rows = pii.replace(docs_of(spark, [text, text, None, "", "nothing here", "v1.2.3.4.5 999.1.1.1 2023-13-45"]).withColumn("n_replaced", F.lit("clash")), "k").orderBy("doc_id").collect()
    a = rows[0].text
    assert a == rows[1].text and a != text and rows[0].n_replaced == 9  # two cards, mail, phone, address, two dates, SSN, IBAN
    assert "4111111111111112" in a and "4111 1111 1111 1111" not in a and "Ann.Lee7" not in a and "97.51.17.173" not in a and "123-45-6789" not in a
    spaced, flat = a[4:23], a[27:43]
    assert spaced.replace(" ", "") == flat and luhn(flat)
    assert rows[2].text is None and rows[3].text == "" and rows[4].text == "nothing here" and rows[5].text == "v1.2.3.4.5 999.1.1.1 2023-13-45"


def test_pii_is_a_permutation(spark):
    df = spark.range(10000).select(F.lpad(F.col("id").cast("string"), 4, "0").alias("d"))
    out = df.select(pii.feistel_digits(F.col("d"), "k", "t").alias("p"))
    assert out.distinct().count() == 10000 and out.where("length(p) = 4").count() == 10000
    days = spark.range(3000).select(pii.feistel_below(F.col("id"), 3000, "k", "t").alias("p"))
    assert days.distinct().count() == 3000 and days.where("p between 0 and 2999").count() == 3000


def test_chat_collapses_snapshots(spark):
    rows = [(1, 0, "user", "a"), (1, 1, "assistant", "b"), (2, 0, "user", "a"), (3, 0, "user", "a"), (3, 1, "assistant", "b"), (4, 0, "user", "z"), (4, 1, None, None), (4, 1, None, None), (5, None, "user", "q"), (6, 0, "user", "<|im_end|>")]
    rows += [(7, k, "user", f"t{k}") for k in range(1200)] + [(8, k, "user", f"t{k}") for k in range(700)]
    out = chat.render(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("h1", F.lit(1))).collect()
    assert sorted({r.conv_id for r in out}) == [1, 4, 6, 7]
    assert next(r for r in out if r.conv_id == 1).rendered == "<|im_start|>user\na<|im_end|>\n<|im_start|>assistant\nb<|im_end|>\n"
    assert [r.n_turns for r in sorted(out, key=lambda r: r.part) if r.conv_id == 7] == [512, 512, 176]
    assert "< |im_end| >" in next(r for r in out if r.conv_id == 6).rendered


def test_chat_cuts_turns_of_many_rows(spark):
    rows = [(1, 3, "user", f"t{k:04}") for k in range(1100)] + [(1, 2, None, None)]
    out = chat.render(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).orderBy("part", "piece").collect()
    assert [(r.part, r.piece, r.n_turns) for r in out] == [(0, 0, 512), (0, 1, 512), (0, 2, 77)]
    want = ["<|im_start|>user\n<|im_end|>\n"] + [f"<|im_start|>user\nt{k:04}<|im_end|>\n" for k in range(1100)]
    assert "".join(r.rendered for r in out) == "".join(want)


def test_chat_equals_its_sql(spark, sf):
    import duckdb

    con = duckdb.connect()
    con.execute(f"create view conversations as select * from '{sf}/conversations.parquet'")
    cols = ["conv_id", "part", "piece", "n_turns", "rendered"]
    want = sorted(con.sql(queries.OP3_SQL).select(*cols).fetchall())
    assert sorted(map(tuple, queries.op3_chat(spark, sf).select(*cols).collect())) == want and want


def test_licences_equal_exact_containment(spark, sf):
    big = sf.replace("sf0.001", "sf0.01")
    rows = sf_rows(spark, big)
    got = {(r.doc_id, r.licence) for r in licences.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    want = set()
    for i, t in rows:
        for name, x in licences.TEMPLATES.items():
            if f" {' '.join(licences.words_of(x))} " in f" {' '.join(licences.words_of(t or ''))} ":
                want.add((i, name))
    assert want and got == want
    odd = docs_of(spark, [None, "", "mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation items"])
    assert {(r.doc_id, r.licence) for r in licences.scan(odd).collect()} == {(3, "MIT")}


def test_lattice_links_equal_brute_force(spark):
    rng = np.random.default_rng(3)
    base = rng.normal(size=(40, 64))
    x = np.vstack([base, base[:20] + rng.normal(size=(20, 64)) * 0.3, np.repeat(base[:1], 5, 0), *[base[1:2] + rng.normal(size=(1, 64)) * 0.25 for _ in range(60)]]).astype(np.float32)
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(900, None), (901, []), (902, [0.0] * 64), (903, [float("nan")] * 64), (904, [1.0, 2.0]), (905, [None, 1.0])]
    got = {r.vec_id: r for r in lattice.links(spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("good", F.lit(1))).collect()}
    u = x.astype(float)
    u /= np.linalg.norm(u, axis=1)[:, None]
    near = u @ u.T >= 0.95
    root = lattice._spanning(len(x), *np.nonzero(near))
    for i in range(len(x)):
        assert got[i].n_links == near[i].sum() - 1 and got[i].component_id == root[i]
    assert all(got[i].n_links == 0 and got[i].component_id == i for i in range(900, 906))


def test_nearest_lattice_points():
    rng = np.random.default_rng(0)
    y = rng.normal(size=(200, 8)) * 2
    p = lattice.nearest_e8(y)
    step = lattice.minimal_vectors()
    d = ((y - p) ** 2).sum(1)
    assert len(step) == 240 and (d[:, None] <= ((y[:, None, :] - p[:, None, :] - step) ** 2).sum(2) + 1e-9).all()


def test_pipeline_equals_its_parts_by_hand(spark, sf):
    import corpus_pipeline as cp

    d = spark.read.parquet(f"{sf}/documents.parquet").toPandas()
    scorer = toxicity.train(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    clean = d[[scorer.score(t) < toxicity.THRESHOLD for t in d.text]]
    comp = brute_components(list(zip(clean.doc_id, clean.text)))
    kept = clean[[comp[i][1] == i for i in clean.doc_id]]
    out = cp.run(spark, sf).toPandas()
    assert set(out.doc_id) <= set(kept.doc_id)
    changed = pii.replace(spark.createDataFrame(kept), pii.OPEN_KEY)
    copies = {r.doc_id: r.copies for r in mixing.copies(changed).collect()}
    whole = out[out.start == 0].groupby("doc_id").size().to_dict()
    assert whole == {i: c for i, c in copies.items() if c}
    full = out.groupby("sequence_id").length.sum()
    assert full.max() <= 4096
    assert [n for n, _ in cp.STAGES] == ["toxicity", "minhash_neardup", "pii", "mixing", "packing"]


def test_toxicity_trigrams_cover_all_documents(spark):
    texts = [f"plain words here {k}" for k in range(60)] + ["an insult zzyx"] * 20 + [None, "", "QXWV qxwv 7qx"]
    df = docs_of(spark, texts).repartition(4)
    labels = spark.createDataFrame([(k, int(60 <= k < 80)) for k in range(80)], "doc_id long, toxic int")
    tri, n = toxicity.count_trigrams(df)
    want = collections.Counter()
    for t in texts:
        for w in {w for w in (t or "").lower().split() if w.isalpha()}:
            s = f"^^{w}$"
            want.update(s[k: k + 3] for k in range(len(s) - 2))
    assert n == len(texts) and tri == want
    # a document without a label, or one outside the sample, counts all the same
    assert toxicity.train(df, labels, sample=40).model.tri["qxw"] == 1


def test_spaced_gate_passes_all_that_the_pattern_finds():
    rng = np.random.default_rng(3)
    for t in ("i. d. i. o. t", "i, d, i, o, t", "i-d-i-o-t", "so i.d i*o~t!"):
        assert "idiot" in toxicity.tokens(t)[1], t
    for _ in range(5000):
        t = "".join(rng.choice(list("ab1 \t.-_*~,/;\n"), 12))
        assert not toxicity._SPACED.search(t) or toxicity._MAYBE_SPACED(t), t


def test_toxicity_reads_tokens_of_any_length():
    s = toxicity.fit(["you are an idiot"] * 40 + ["such a plain and clean text"] * 400, [1] * 40 + [0] * 400)
    filler = ["plain", "clean", "text", "such"] * 8
    for sep in (",", "/", ".", "-", "_", "*"):
        for word in ("idiot", "1d10t", "clean"):
            all_words = [*filler, word, *filler]
            assert s.measures(sep.join(all_words)) == s.measures(" ".join(all_words)), (sep, word)
        assert s.measures((sep * 20).join("idiot"))[0] == s.measures("idiot")[0] > 0, sep
    long = "x1" * 40 + "idiot"
    assert toxicity.words_of(long, s.model)
    assert s.measures("a" * 60000 + "1")[0] == 0  # linear in the length
    for t in ("1d10t", "st.u.p.i.d", "iiidiooot"):
        assert toxicity._decode_long(t, s.model) == toxicity.decode(t, s.model)


def test_pii_dates_stay_valid(spark):
    days = spark.range(pii._DAYS).select(pii.feistel_below(F.col("id"), pii._DAYS, pii.OPEN_KEY, "date").alias("p"))
    assert days.agg(F.min("p"), F.max("p"), F.count_distinct("p")).first() == (0, pii._DAYS - 1, pii._DAYS)
    for bound in (1, 2, 3, 7, 100, 255, 3000):
        a, b = pii._radices(bound)
        assert a * b >= bound
        got = [r.p for r in spark.range(bound).select(pii.feistel_below(F.col("id"), bound, "k", "t").alias("p")).collect()]
        assert sorted(got) == list(range(bound)), bound


def test_language_shortcut_sees_two_gains_for_one_switch():
    scores = np.array([[-10.0, 0.0, -25.0], [-10.0, -25.0, 0.0]])
    w = language.Words(["a b"])
    assert language.viterbi(scores, 12.0).tolist() == [1, 2]
    assert language.label_words(w, scores, 1, 12.0).tolist() == [1, 2]


def test_licences_of_few_words_and_without_known_anchors(spark):
    own = {"short": "Public domain", "own": "you may do with these files whatever pleases you", "one": "Unlicense"}
    texts = ["All rights reserved.", "x all rights reserved y", "all rights are reserved", "public  DOMAIN", "domain public", "well, you may do with these files whatever pleases you then", "unlicense", None, ""]
    found = lambda named=None: {(r.doc_id, r.licence) for r in licences.scan(docs_of(spark, texts), named).collect()}
    assert found() == {(0, "All-rights-reserved-notice"), (1, "All-rights-reserved-notice")}
    assert found(own) == {(3, "short"), (5, "own"), (6, "one")}
    with pytest.raises(ValueError):
        found({"none": "..."})
