"""The batch tokenizer against the tokenizer itself, and packing of odd tables."""

import random

import numpy as np
from detour import _tokenizer_assets
import pyarrow as pa
from hypothesis import given, settings, strategies as st
from pyspark.sql import functions as F

from detour.llm import packing
from detour.llm.wordbpe import BatchTokenizer

PATH = _tokenizer_assets.path("word_bpe_49k.json")
TOK = BatchTokenizer(PATH)


def agree(texts):
    ids, edge = TOK.encode(pa.array(texts, pa.string()))
    for i, want in enumerate(TOK.tok.encode_batch(texts, add_special_tokens=False)):
        assert ids[edge[i]: edge[i + 1]].tolist() == want.ids, texts[i]


def test_ids_equal_the_tokenizers(spark, sf):
    assert TOK.by_word
    rng = random.Random(5)
    odd = ["<|endoftext|>", "<|", "'s", "'ll", "İ", "ſ", "é", " ", "\u0085", "\x1c", "　", "日本", "Я", "Ⱥ", "𝒜", "ﬁ", "ΑΣ"]
    letters = [chr(c) for c in range(0x260)] + list("abcdefghij  ''.,!12\n\t") * 20 + odd * 5
    agree(["".join(rng.choice(letters) for _ in range(rng.randint(0, 90))) for _ in range(8000)])
    agree(["", " ", "\n\n", "x" * 500, "a" * 64, "a" * 65, "aaaa aaa aa a", "ab" * 32 + " " + "th" * 20, "²³½ ª º"])
    agree([r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()])


@settings(max_examples=300, deadline=None)
@given(st.lists(st.text(alphabet=st.characters(exclude_categories=["Cs"]), max_size=40), max_size=6))
def test_any_text(texts):
    agree(texts)


def test_other_tokenizers_encode_whole_texts():
    other = BatchTokenizer(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = ["a  b", "", " x\n"]
    ids, edge = other.encode(pa.array(texts, pa.string()))
    assert not other.by_word
    assert [ids[edge[i]: edge[i + 1]].tolist() for i in range(3)] == [e.ids for e in other.tok.encode_batch(texts, add_special_tokens=False)]


def test_spans_cover_rows_once():
    for sizes in ([], [0], [5, 5, 5], [100, 1, 1], [1, 100, 1], [0] * 9):
        spans = list(packing._spans(np.array(sizes, np.int64), 10))
        assert [k for a, b in spans for k in range(a, b)] == list(range(len(sizes)))


def test_repeated_rows_and_one_long_text(spark):
    rows = [(7, "same words again")] * 3000 + [(None, None)] * 3000 + [(8, "long " * 50_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    for name in ("nth", "grp", "sequence_id", "start"):
        df = df.withColumn(name, F.lit("clash"))
    out = packing.pack(df, PATH).toPandas()
    assert (out.doc_id == 7).sum() == 3000 and out.doc_id.isna().sum() == 3000
    assert out[out.doc_id == 8].length.sum() == 50_001
    s = out.sort_values(["sequence_id", "offset"])
    assert ((s.groupby("sequence_id").length.cumsum() - s.length) == s.offset).all()
    assert s.groupby("sequence_id").length.sum().max() <= 4096
    # equal rows don't meet in one group
    groups = out[out.doc_id == 7].sequence_id // 2**32
    assert groups.nunique() > 1
