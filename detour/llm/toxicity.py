"""Toxicity by noisy-channel deobfuscation.

A token that may be disguised (digits or signs inside a word, letters repeated, letters spaced
out) becomes a lattice: at each character the letters it may stand for, or nothing. Viterbi
decoding under a character trigram model with fixed channel costs restores the word; ordinary
tokens are only lower-cased and trimmed of signs. Tokens of more than LONG characters that are not
all letters are cut at separators first, and each part is a token; single letters in a row are
also joined. A text's features are its distinct restored
words and their prefixes.

Scoring: features that go with toxic labels by more than chance (a likelihood-ratio test,
Bonferroni-corrected over all features seen) each carry a shrunken share of toxic texts; a text
scores by a logistic model of its summed evidence -log(1 - share), the number of words that carry
any, and its number of distinct words.

The shares and the logistic model are fitted on a bounded sample: texts whose hash falls below
SAMPLE / (number of usable labels), so about SAMPLE texts, whatever the size of the table. The
trigrams are counted over all documents. Every text is scored in whole.

Null and empty texts have no features and score like any text without evidence. Repeated rows
score alike; a doc_id labelled twice counts as toxic if any label says so. Without usable
labels every text scores 0. Extra columns are ignored.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from detour.llm.textkernel import release_memory

SAMPLE = 4000
STEP = 512
LONG = 40
THRESHOLD = 0.3
PREFIXES = (4, 5, 6, 7, 8)
_CACHE = 200_000
_VOCABULARY = 50_000

# What a character in a disguised word may stand for
LEET = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "gb", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "(": "c", "<": "c", "€": "e", "£": "l", "¡": "i", "*": "aeiou", "#": "aeiou"}
COST_LEET, COST_DROP, COST_SIGN, COST_KEEP, COST_REPEAT = 0.7, 4.0, 0.5, 0.05, 0.3
SEPARATORS = "._-~, \t/"

_EDGE = re.compile(r"^[\W_]+|[\W_]+$")
_PLAIN = re.compile(r"[^\W\d_]+")
_REPEAT = re.compile(r"(.)\1\1")
# three or more single characters set apart by blanks or single signs
_SPACED = re.compile(r"(?<![^\W_])[^\W_](?:[ \t]*[ \t.\-_*~,/][ \t]*[^\W_]){2,}(?![^\W_])")
# every match of _SPACED holds one of these: two single characters, each after signs or blanks
_MAYBE_SPACED = re.compile(r"[ \t.\-_*~,/][^\W_][ \t.\-_*~,/]+[^\W_](?![^\W_])").search
_CUTS = re.compile(r"[._\-~,/;:]+")
_SIGN_CUTS = re.compile(r"[\W_]+")
_NUMERIC = re.compile(r"[\d\W_]+")
_SIGNS = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~\u00a1\u00bf\u00ab\u00bb\u201c\u201d\u2018\u2019\u2026"
_EDGE_LEET = re.compile(r"^[$@!|(+][^\W_]|[^\W_][$@]{1,2}$")


def add_trigrams(tri: dict[str, float], word: str, count: float) -> None:
    s = f"^^{word}$"
    for k in range(len(s) - 2):
        g = s[k: k + 3]
        tri[g] = tri.get(g, 0.0) + count


class CharModel:
    """Character trigrams with backing-off to bigrams and letters, as log probabilities."""

    def __init__(self, words: dict[str, int], tri: dict[str, float] | None = None):
        """Counts of words, on top of trigram counts where these are given."""
        self.tri: dict[str, float] = dict(tri or {})
        for w, c in words.items():
            add_trigrams(self.tri, w, c)
        self.bi: dict[str, float] = {}
        for g, c in self.tri.items():
            self.bi[g[:2]] = self.bi.get(g[:2], 0.0) + c
        self.alphabet = 40.0
        self.memo: dict[str, float] = {}

    def logp(self, context: str, char: str) -> float:
        g = context + char
        v = self.memo.get(g)
        if v is None:
            v = self.memo[g] = float(np.log((self.tri.get(g, 0.0) + 0.5) / (self.bi.get(context, 0.0) + 0.5 * self.alphabet)))
        return v


def lattice(token: str) -> list[list[tuple[str, float]]]:
    """For each character of a lower-cased token its readings and their costs; '' drops it."""
    out: list[list[tuple[str, float]]] = []
    for k, c in enumerate(token):
        if c.isalpha():
            reads = [(c, COST_KEEP)]
            if k and token[k - 1] == c:
                reads.append(("", COST_REPEAT))
        else:
            reads = [(x, COST_LEET) for x in LEET.get(c, "")]
            reads.append(("", COST_SIGN if c in SEPARATORS else COST_DROP))
        out.append(reads)
    return out


def decode(token: str, model: CharModel) -> str:
    """The likeliest word behind a token: Viterbi over its lattice, states are the last two letters."""
    if len(token) > LONG:
        return _decode_long(token, model)
    beam: dict[str, tuple[float, str]] = {"^^": (0.0, "")}
    for reads in lattice(token):
        now: dict[str, tuple[float, str]] = {}
        for context, (cost, word) in beam.items():
            for char, c in reads:
                if char:
                    state, total, out = context[1] + char, cost + c - model.logp(context, char), word + char
                else:
                    state, total, out = context, cost + c, word
                if state not in now or (total, out) < now[state]:
                    now[state] = (total, out)
        beam = now
    return min((cost - model.logp(context, "$"), word) for context, (cost, word) in beam.items())[1]


def _decode_long(token: str, model: CharModel) -> str:
    """decode in time linear in the token's length: words are chains of letters until the end."""
    beam: dict[str, tuple[float, tuple | None]] = {"^^": (0.0, None)}
    for reads in lattice(token):
        now: dict[str, tuple[float, tuple | None]] = {}
        for context, (cost, word) in beam.items():
            for char, c in reads:
                if char:
                    state, total, out = context[1] + char, cost + c - model.logp(context, char), (word, char)
                else:
                    state, total, out = context, cost + c, word
                if state not in now or total < now[state][0]:
                    now[state] = (total, out)
        beam = now
    word = min(((cost - model.logp(context, "$"), context, word) for context, (cost, word) in beam.items()), key=lambda x: x[:2])[2]
    letters = []
    while word is not None:
        word, char = word
        letters.append(char)
    return "".join(reversed(letters))


def cut(token: str) -> tuple[list[str], list[str]]:
    """A long token's parts between separators, and its runs of three or more single characters joined.

    Parts that are still long are cut at every sign."""
    parts = []
    for part in _CUTS.split(token):
        parts += [part] if len(part) <= LONG or part.isalnum() else _SIGN_CUTS.split(part)
    parts = [p for p in parts if p]
    runs, run = [], ""
    for p in [*parts, ""]:
        if len(p) == 1 and p.isalnum():
            run += p
        else:
            if len(run) > 2:
                runs.append(run)
            run = ""
    return parts, runs


def readings(token: str, model: CharModel) -> list[str]:
    """A token's words: itself where nothing is disguised, else decoded; numbers have none."""
    core = token.strip(_SIGNS)
    if not core:
        return []
    if core.isalpha():
        out = [decode(core, model), core] if _REPEAT.search(core) else [core]
        # a sign or two at the edges may stand for letters ($tupid, clas$)
        if core != token and _EDGE_LEET.search(token):
            out.append(decode(token.strip(".,;:?!\"'()[]{}%&*#"), model))
        return out
    core = _EDGE.sub("", token)
    if not core or _NUMERIC.fullmatch(core):
        return []
    whole = token.strip(".,;:?\"'()[]{}")
    return [decode(whole if len(whole) <= len(core) + 2 else core, model)]


def features(word: str) -> list[str]:
    return [word, *(f"{word[:n]}~" for n in PREFIXES if len(word) > n)]


def tokens(text: str) -> tuple[set[str], list[str]]:
    """Distinct lower-cased tokens, long ones in parts, and runs of spaced-out characters joined."""
    low = text.lower()
    spaced = [re.sub(r"[^\w]|_", "", m) for m in _SPACED.findall(low)] if _MAYBE_SPACED(low) else []
    words = set(low.split())
    for w in [w for w in words if len(w) > LONG and not w.isalpha()]:
        parts, runs = cut(w)
        words.discard(w)
        words.update(parts)
        spaced += [r for r in runs if r not in spaced]
    return words, spaced


def words_of(token: str, model: CharModel) -> list[str]:
    return [f for w in readings(token, model) if w for f in features(w)]


class Scorer:
    """Scores texts with a fitted model; keeps words' evidence between texts.

    weights: of 1, the summed evidence, the number of words with evidence, and the log of the
    number of distinct words."""

    def __init__(self, model: CharModel, shares: dict[str, float], weights: tuple[float, ...]):
        self.model, self.shares, self.weights, self.cache = model, shares, weights, {}
        self.starts = {f[:3] for f in shares}

    def evidence(self, token: str) -> float:
        v = self.cache.get(token)
        if v is None:
            if token.isalpha() and token[:3] not in self.starts and not _REPEAT.search(token):
                v = 0.0
            else:
                v = max((self.shares.get(f, 0.0) for f in words_of(token, self.model)), default=0.0)
                v = float(-np.log1p(-v)) if v else 0.0
            if len(self.cache) > _CACHE:
                self.cache.clear()
            self.cache[token] = v
        return v

    def measures(self, text: str | None) -> tuple[float, float, float]:
        words, spaced = tokens(text or "")
        cache, learn = self.cache, self.evidence
        found = [v for w in words if (v := cache.get(w) if w in cache else learn(w))]
        found += [v for run in spaced if (v := learn(run))]
        return sum(sorted(found)), float(len(found)), float(np.log1p(len(words)))

    def score(self, text: str | None) -> float:
        if not self.shares:
            return 0.0
        e, k, n = self.measures(text)
        w = self.weights
        return float(1.0 / (1.0 + np.exp(-(w[0] + w[1] * e + w[2] * k + w[3] * n * (k > 0)))))


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0) -> np.ndarray:
    """Logistic regression by Newton steps; the first column is not penalised."""
    w = np.zeros(x.shape[1])
    pen = np.full(x.shape[1], ridge)
    pen[0] = 1e-3
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + np.diag(pen), x.T @ (y - p) - pen * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def count_trigrams(docs: DataFrame) -> tuple[dict[str, float], int]:
    """Character trigrams of the distinct letter-only tokens of every document, and the number of documents."""

    def run(batches):
        tri: dict[str, float] = {}
        words: dict[str, int] = {}
        n = 0

        def fold():
            for w, c in words.items():
                add_trigrams(tri, w, c)
            words.clear()

        for batch in batches:
            n += len(batch)
            for t in batch.column(0):
                for w in set((t.as_py() or "").lower().split()):
                    if w.isalpha():
                        words[w] = words.get(w, 0) + 1
                if len(words) > _VOCABULARY:
                    fold()
        fold()
        # the empty key carries the number of documents
        tri[""] = n
        keys = list(tri)
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), pa.array([int(tri[g]) for g in keys], pa.int64())], names=["gram", "n"])
        release_memory()

    # letters bound the number of trigrams, not documents
    rows = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(run, "gram string, n long").groupBy("gram").agg(F.sum("n").alias("n")).toArrow()
    tri = dict(zip(rows.column("gram").to_pylist(), map(float, rows.column("n").to_pylist())))
    return tri, int(tri.pop("", 0))


def fit(texts: list[str], toxic: list[int], tri: dict[str, float] | None = None, n_docs: int = 0) -> Scorer:
    """A scorer from labelled texts; trigrams are those given, of ``n_docs`` documents, else the texts' own."""
    sets = [tokens(t or "") for t in texts]
    n, bad = len(texts), sum(toxic)
    if tri is None:
        tri, n_docs = {}, n
        for words, _ in sets:
            for w in words:
                if w.isalpha():
                    add_trigrams(tri, w, 1)
    model = CharModel({}, tri)
    if not n or not bad or bad == n:
        return Scorer(model, {}, (0.0,) * 4)
    memo: dict[str, list[str]] = {}
    tox: dict[str, int] = {}
    every: dict[str, int] = {}
    for (words, spaced), y in zip(sets, toxic):
        seen: set[str] = set()
        for w in [*words, *spaced]:
            f = memo.get(w)
            if f is None:
                f = memo[w] = words_of(w, model)
            seen.update(f)
        for f in seen:
            every[f] = every.get(f, 0) + 1
            if y:
                tox[f] = tox.get(f, 0) + 1
    p0 = bad / n
    need = float(np.log(max(2.0, len(every)) / 0.05))
    shares = {}
    for f, k in tox.items():
        m = every[f]
        if k < 3 or k / m <= p0:
            continue
        p = k / m
        gain = k * np.log(p / p0) + ((m - k) * np.log((1 - p) / (1 - p0)) if m > k else 0.0)
        share = (k + 2 * p0) / (m + 2)
        if gain >= need and share >= 0.3:
            shares[f] = share
    # words that carry evidence become likelier readings of a disguise
    scorer = Scorer(CharModel({f: max(5, n_docs // 10) for f in shares if f.isalpha()}, tri), shares, (0.0,) * 4)
    x = np.array([scorer.measures(t) for t in texts])
    x = np.column_stack([np.ones(n), x[:, 0], x[:, 1], x[:, 2] * (x[:, 1] > 0)])
    scorer.weights = tuple(float(v) for v in _logistic(x, np.array(toxic, float)))
    return scorer


def _is_held_out():
    return F.crc32(F.col("doc_id").cast("string")) % 4 == 2


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Scorer:
    """Fit on about ``sample`` labelled texts outside the held-out quarter, with the trigrams of all documents."""
    usable = labels.where("toxic is not null and doc_id is not null").where(~_is_held_out()).groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    n = usable.count()
    if not n:
        return fit([], [])
    part = min(1.0, sample / n)
    drawn = usable.where(F.pmod(F.xxhash64("doc_id", F.lit(29)), F.lit(1 << 30)) < int(part * (1 << 30)))
    # about ``sample`` rows by construction; an id that many rows share can't make them more than twice that
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(drawn), "doc_id").select("doc_id", "text", "toxic").distinct()
    rows = rows.orderBy(F.xxhash64("doc_id", "text"), "doc_id", "text").limit(2 * sample).toArrow()
    rows = rows.sort_by([("doc_id", "ascending"), ("text", "ascending")])
    texts, toxic = rows.column("text").to_pylist(), rows.column("toxic").to_pylist()
    del rows
    scorer = fit(texts, toxic, *count_trigrams(docs))
    scorer.cache = {}
    del texts
    release_memory()
    return scorer


def score(docs: DataFrame, scorer: Scorer, keep: list[str] | None = None) -> DataFrame:
    """docs (or the columns ``keep`` of it) with toxicity_score added; a column of that name is replaced."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast((scorer.model.tri, scorer.model.bi, scorer.shares, scorer.weights))
    cols = [c for c in (docs.columns if keep is None else keep) if c.lower() != "toxicity_score"]

    def run(batches):
        tri, bi, shares, weights = shared.value
        model = CharModel({})
        model.tri, model.bi = tri, bi
        mine = Scorer(model, shares, weights)
        for batch in (b.slice(lo, STEP) for b in batches for lo in range(0, len(b), STEP)):
            s = [mine.score(t.as_py()) for t in batch.column(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(s, pa.float64())], names=[*cols, "toxicity_score"])
        mine.cache = {}
        release_memory()

    text = F.col("text").cast("string").alias("text_to_score" + "_" * max(map(len, cols), default=0))
    schema = docs.select(*cols).schema.add("toxicity_score", "double")
    return docs.select(*cols, text).mapInArrow(run, schema)


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    out = score(docs, train(docs, labels), keep=["doc_id"])
    return out.select("doc_id", _is_held_out().alias("held_out"), F.col("toxicity_score").alias("score"), (F.col("toxicity_score") >= THRESHOLD).cast("int").alias("predicted"))
