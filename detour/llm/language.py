"""Language identification with spans.

Words are runs of letters. A word's script (by code-point ranges) narrows its candidate
languages to those seen with that script; each candidate scores the word by character
trigrams with naive Bayes, and Viterbi over a text's words with a fixed penalty for every
switch labels its spans. A text's language is the one whose spans hold most letters; its
score is that language's posterior share over the words' letters, between 0 and 1.

Everything runs over flat numpy arrays of whole batches. A text whose best single language
can't be beaten by any switching path (no stretch of words favours another language by more
than the penalty) needs no Viterbi pass; that test is exact.

Fitted on a bounded sample: rows whose hash falls below SAMPLE / rows, so about SAMPLE texts.
Null texts and texts without a letter give ``und`` with score 0 and no spans; words in scripts
that were never seen count for no language. Rows with a null language aren't learned from.
Without any usable row all texts give ``und``. Repeated rows are treated alike; extra columns
are ignored. Ties go to the language first in code-point order.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

SAMPLE = 3000
PENALTY = 12.0
HASH_BITS = 18
CELLS = (1 << HASH_BITS) + 1
CHUNK_CHARS = 1 << 20
UND = "und"

# First code point of each range and its script; 0 holds no letters of its own
SCRIPT_RANGES = (
    (0x0000, 0), (0x0041, 1), (0x0370, 2), (0x0400, 3), (0x0530, 4), (0x0590, 5), (0x0600, 6), (0x0700, 7),
    (0x0900, 8), (0x0980, 9), (0x0E00, 10), (0x0F00, 11), (0x10A0, 12), (0x1100, 13), (0x1200, 14), (0x1E00, 1),
    (0x1F00, 2), (0x2000, 0), (0x2C60, 1), (0x2E00, 0), (0x3040, 15), (0x3100, 16), (0x3200, 0), (0x3400, 16),
    (0xA000, 17), (0xA640, 3), (0xA720, 1), (0xA800, 17), (0xAC00, 13), (0xD800, 0), (0xF900, 16), (0xFB00, 1),
    (0xFB50, 6), (0xFE00, 0), (0xFE70, 6), (0xFF00, 0), (0xFF21, 1), (0xFF66, 15), (0xFFF0, 0), (0x10000, 17), (0x1F000, 0), (0x20000, 16),
)
_STARTS = np.array([a for a, _ in SCRIPT_RANGES], np.uint32)
_SCRIPT = np.array([b for _, b in SCRIPT_RANGES], np.int8)
SCRIPTS = int(_SCRIPT.max()) + 1


#: No letter of Unicode lies from here on.
_LIMIT = 0x34000


def _tables() -> tuple[np.ndarray, np.ndarray]:
    chars = [chr(c) for c in range(_LIMIT)]
    letter = np.array([c.isalpha() for c in chars])
    lower = np.array([ord(c.lower()) if len(c.lower()) == 1 else ord(c) for c in chars], np.uint32)
    return letter, lower


_LETTER, _LOWER = _tables()


class Words:
    """The words of some texts, flat: text, first and last+1 character, script, and trigram hashes."""

    def __init__(self, texts: list[str]):
        code = np.frombuffer("\n".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
        size = np.array([len(t) + 1 for t in texts], np.int64)
        self.start = np.concatenate([[0], np.cumsum(size)])
        small = np.where(code < _LIMIT, code, 0)
        letter = _LETTER[small]
        code = np.where(code < _LIMIT, _LOWER[small], code)
        pad = np.concatenate([[False], letter, [False]])
        edge = np.flatnonzero(pad[1:] != pad[:-1])
        self.a, self.b = edge[::2], edge[1::2]
        self.text = np.searchsorted(self.start, self.a, "right") - 1
        first = code[self.a] if len(self.a) else np.zeros(0, np.uint32)
        self.script = _SCRIPT[np.searchsorted(_STARTS, first, "right") - 1].astype(np.int64)
        # trigrams over ^word$: one for each letter, centred on it
        mark = np.where(letter, code, np.uint32(1))
        padded = np.concatenate([[np.uint32(1)], mark, [np.uint32(1)]]).astype(np.uint64)
        h = padded[:-2] * np.uint64(0x9E3779B97F4A7C15) + padded[1:-1] * np.uint64(0xC2B2AE3D27D4EB4F) + padded[2:] * np.uint64(0x165667B19E3779F9)
        h ^= h >> np.uint64(29)
        self.hash = ((h * np.uint64(0xBF58476D1CE4E5B9)) >> np.uint64(64 - HASH_BITS)).astype(np.int32)
        # signs have a cell of their own, which weighs nothing
        self.hash[~letter] = 1 << HASH_BITS


class LanguageModel:
    def __init__(self, langs: list[str], logp: np.ndarray, allowed: np.ndarray):
        self.langs, self.logp, self.allowed = langs, logp, allowed

    def word_scores(self, w: Words) -> np.ndarray:
        """(words, languages) log likelihoods relative to each word's best; barred scripts are neutral."""
        out = np.zeros((len(w.a), len(self.langs)), np.float32)
        if not len(w.a):
            return out
        for k in range(len(self.langs)):
            out[:, k] = np.add.reduceat(self.logp[k][w.hash], w.a)
        ok = self.allowed[w.script]
        any_ok = ok.any(1)
        out = np.where(ok, out, np.float32(-60) + out.min(1, keepdims=True))
        out[~any_ok] = 0
        return out - out.max(1, keepdims=True)


def viterbi(scores: np.ndarray, penalty: float = PENALTY) -> np.ndarray:
    """Best language of each word: maximal sum of scores less ``penalty`` per switch."""
    n, k = scores.shape
    back = np.zeros((n, k), bool)
    best_at = np.zeros(n, np.int64)
    v = scores[0].astype(np.float64)
    for i in range(1, n):
        j = int(v.argmax())
        best_at[i] = j
        jump = v[j] - penalty
        switch = v < jump
        back[i] = switch
        v = np.where(switch, jump, v) + scores[i]
    path = np.empty(n, np.int64)
    at = int(v.argmax())
    for i in range(n - 1, -1, -1):
        path[i] = at
        if i and back[i, at]:
            at = int(best_at[i])
    return path


def label_words(w: Words, scores: np.ndarray, n_texts: int, penalty: float = PENALTY) -> np.ndarray:
    """Language index of each word, by text."""
    k = scores.shape[1]
    if not len(scores) or not k:
        return np.zeros(len(scores), np.int64)
    first = np.searchsorted(w.text, np.arange(n_texts + 1), "left")
    run = np.concatenate([np.zeros((1, k)), np.cumsum(scores, 0, dtype=np.float64)])
    total = run[first[1:]] - run[first[:-1]]
    best = total.argmax(1)
    label = best[w.text]
    d = scores - scores[np.arange(len(scores)), label][:, None]
    for t in _may_switch(d, first, penalty):
        a, b = first[t], first[t + 1]
        label[a:b] = viterbi(scores[a:b], penalty)
    return label


def _may_switch(d: np.ndarray, first: np.ndarray, penalty: float) -> list[int]:
    """Texts where switching may pay; no other can have a better path than its best single language.

    m stretches in other languages need m - 1 switches at least, and one if m is 1, so one of them must
    gain more than half the penalty, and all together more than the penalty."""
    if not len(d):
        return []
    hot = d.max(1) > 0
    texts = np.flatnonzero((np.add.reduceat(np.where(hot, d.max(1), 0), np.minimum(first[:-1], len(d) - 1)) > penalty) & (first[1:] > first[:-1]))
    out = []
    for t in texts.tolist():
        part = d[first[t]: first[t + 1]].astype(np.float64)
        s = np.concatenate([np.zeros((1, part.shape[1])), np.cumsum(part, 0)])
        if (s - np.minimum.accumulate(s, 0)).max() > penalty / 2:
            out.append(t)
    return out


def fit(texts: list[str], langs: list[str]) -> LanguageModel:
    names = sorted(set(langs))
    counts = np.zeros((len(names), 1 << HASH_BITS))
    allowed = np.zeros((SCRIPTS, len(names)), bool)
    for k, name in enumerate(names):
        mine = [t for t, g in zip(texts, langs) if g == name and t]
        share = np.zeros(SCRIPTS)
        for part in _parts(mine):
            w = Words(part)
            counts[k] += np.bincount(w.hash, minlength=CELLS)[:-1]
            share += np.bincount(w.script, weights=(w.b - w.a), minlength=SCRIPTS)
        allowed[:, k] = (share > 0.01 * max(1.0, share.sum())) & (np.arange(SCRIPTS) > 0)
    used = max(1, int((counts.sum(0) > 0).sum()))
    logp = np.log((counts + 0.5) / (counts.sum(1, keepdims=True) + 0.5 * used)).astype(np.float32)
    return LanguageModel(names, np.column_stack([logp, np.zeros(len(names), np.float32)]), allowed)


def _parts(texts: list[str]):
    """Texts in groups of about CHUNK_CHARS characters."""
    part, size = [], 0
    for t in texts:
        part.append(t)
        size += len(t)
        if size > CHUNK_CHARS:
            yield part
            part, size = [], 0
    if part:
        yield part


def predict(model: LanguageModel, texts: list[str | None]) -> tuple[list[str], list[float], list[list[tuple[int, int, str]]]]:
    """Language, score and spans (first character, last+1, language) of each text."""
    names, scores_out, spans_out = [], [], []
    for part in _parts([t or "" for t in texts]):
        w = Words(part)
        n = len(part)
        if not model.langs:
            names += [UND] * n
            scores_out += [0.0] * n
            spans_out += [[] for _ in range(n)]
            continue
        sc = model.word_scores(w)
        label = label_words(w, sc, n)
        k = len(model.langs)
        size = (w.b - w.a).astype(np.float64)
        known = model.allowed[w.script].any(1)
        cell = np.bincount(w.text * k + label, weights=size * known, minlength=n * k).reshape(n, k)
        post = np.exp(np.clip(sc.astype(np.float64), -30, 0))
        post /= post.sum(1, keepdims=True)
        agree = np.bincount(w.text, weights=size * known * post[np.arange(len(sc)), label], minlength=n)
        letters = np.bincount(w.text, weights=size, minlength=n)
        best = cell.argmax(1)
        edge = np.flatnonzero(np.concatenate([[True], (w.text[1:] != w.text[:-1]) | (label[1:] != label[:-1])])) if len(label) else np.zeros(0, np.int64)
        spans: list[list[tuple[int, int, str]]] = [[] for _ in range(n)]
        for i, j in zip(edge.tolist(), [*(edge[1:] - 1).tolist(), len(label) - 1]):
            t = int(w.text[i])
            spans[t].append((int(w.a[i] - w.start[t]), int(w.b[j] - w.start[t]), model.langs[int(label[i])]))
        for t in range(n):
            names.append(model.langs[int(best[t])] if letters[t] > 0 else UND)
            total = cell[t].sum()
            share = cell[t, best[t]] / total if total else 0.0
            scores_out.append(float(share * agree[t] / total) if total else 0.0)
        spans_out += spans
    return names, scores_out, spans_out


def _held_out():
    return F.crc32(F.col("doc_id").cast("string")) % 5 == 0


def train(docs: DataFrame, sample: int = SAMPLE) -> LanguageModel:
    """Fit on about ``sample`` texts with a known language outside the held-out fifth."""
    usable = docs.select("doc_id", F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang")).where("lang is not null and text is not null and doc_id is not null").where(~_held_out())
    n = usable.count()
    if not n:
        return fit([], [])
    cut = int(min(1.0, sample / n) * (1 << 30))
    # rows are drawn by their content; equal ones are drawn alike, and one of them stands for all
    at = F.pmod(F.xxhash64("doc_id", "text", F.lit(31)), F.lit(1 << 30))
    drawn = usable.where(at < cut).distinct().orderBy(at, "doc_id", "text", "lang").limit(2 * sample)
    rows = drawn.toArrow().sort_by([("doc_id", "ascending"), ("text", "ascending"), ("lang", "ascending")])
    return fit(rows.column("text").to_pylist(), rows.column("lang").to_pylist())


def identify(docs: DataFrame, model: LanguageModel, spans: bool = True) -> DataFrame:
    """doc_id, lang_pred, score and (with ``spans``) the labelled spans of every text."""
    shared = docs.sparkSession.sparkContext.broadcast((model.langs, model.logp, model.allowed))
    span_type = pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32()), ("lang", pa.string())]))

    def run(batches):
        mine = LanguageModel(*shared.value)
        for batch in batches:
            names, scores, found = predict(mine, batch.column(1).to_pylist())
            cols = [batch.column(0), pa.array(names, pa.string()), pa.array(scores, pa.float64())]
            if spans:
                cols.append(pa.array([[{"start": a, "stop": b, "lang": g} for a, b, g in s] for s in found], span_type))
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "lang_pred", "score", "spans"][: len(cols)])

    schema = "doc_id long, lang_pred string, score double" + (", spans array<struct<start: int, stop: int, lang: string>>" if spans else "")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)


def classify(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score, n_spans for every document."""
    out = identify(docs, train(docs))
    return out.select("doc_id", _held_out().alias("held_out"), "lang_pred", "score", F.size("spans").cast("long").alias("n_spans"))
