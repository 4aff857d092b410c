"""Ids of whole batches of texts under a lower-casing word BPE tokenizer, over flat arrays.

The tokenizers meant here drop white space and cut words by a fixed pattern before anything else, so
a text's ids are its words' ids in order. A batch is cut at ASCII white space and its distinct
words are numbered, both in Arrow; each distinct word is then cut into runs of letters, single digits
and runs of signs, and the runs of one length are merged together as one matrix: every step
merges each row's best pair, the leftmost of equals, until no row has one.

Words that this can't be sure to treat as the tokenizer does go through the tokenizer itself: those
with characters from U+0250 on (which may compose or change length in lower case), with an apostrophe or a
special token's mark, and very long ones. A tokenizer of any other build encodes whole texts itself.
"""

from __future__ import annotations

import json
import os
import unicodedata

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

# The build of tokenizers whose words stand alone
_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_STEPS = ["NFC", "Replace", "Lowercase"]
_END = "</w>"

#: Characters of a word beyond which the tokenizer takes it.
_LONG = 64
#: The first character that isn't surely composed already and lower-cased one for one.
_HIGH = 0x250
_NEVER = np.int32(1 << 30)
_SPACE, _LETTER, _DIGIT, _SIGN = range(4)


def _classes() -> np.ndarray:
    """Of each character that a lower-cased word can hold."""
    kinds = {ord(chr(c).lower()) for c in range(_HIGH) if len(chr(c).lower()) == 1}
    out = np.full(max(kinds) + 1, _SIGN, np.int8)
    for c in kinds:
        kind = unicodedata.category(chr(c))[0]
        out[c] = {"L": _LETTER, "N": _DIGIT}.get(kind, _SIGN)
    out[[9, 10, 11, 12, 13, 32, 0x85, 0xA0]] = _SPACE
    return out


def _byte_letters() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies: itself, or one from U+0100 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = iter(range(256, 512))
    keep = set(plain)
    return [chr(b) if b in keep else chr(next(rest)) for b in range(256)]


class BatchTokenizer:
    """``encode(texts)`` gives (ids of all texts, first id of each text and the end)."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        self.tok = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.by_word = _is_known(spec)
        if not self.by_word:
            return
        vocab = spec["model"]["vocab"]
        letters = _byte_letters()
        self.inner = np.array([vocab[c] for c in letters], np.int32)
        self.last = np.array([vocab[c + _END] for c in letters], np.int32)
        pairs = [p if isinstance(p, list) else p.split(" ") for p in spec["model"]["merges"]]
        key = np.array([(vocab[a] << 16) | vocab[b] for a, b in pairs], np.uint32)
        order = np.argsort(key)
        self.key, self.rank = key[order], order.astype(np.int32)
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int32)
        # pairs of single bytes, which every word starts from, by table
        both = np.concatenate([self.inner, self.last])
        self.first_rank = self._ranks(np.repeat(self.inner, 512), np.tile(both, 256)).reshape(256, 512)
        self.kind = _classes()

    def _ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = (a.astype(np.uint32) << np.uint32(16)) | b.astype(np.uint32)
        at = np.searchsorted(self.key, key)
        at[at == len(self.key)] = 0
        return np.where(self.key[at] == key, self.rank[at], _NEVER)

    def _merged(self, raw: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
        """Tokens of words given as a matrix of bytes, as (rows, matrix of ids) by number of ids."""
        tokens = np.concatenate([self.inner[raw[:, :-1]], self.last[raw[:, -1:]]], 1)
        after = raw[:, 1:].astype(np.int32)
        if raw.shape[1] > 1:
            after[:, -1] += 256
        rank = self.first_rank[raw[:, :-1], after]
        rows, out = np.arange(len(raw)), []
        while len(rows):
            if tokens.shape[1] == 1:
                out.append((rows, tokens))
                break
            at = rank.argmin(1)
            line = np.arange(len(rows))
            best = rank[line, at]
            done = best == _NEVER
            if done.any():
                out.append((rows[done], tokens[done]))
                go = ~done
                rows, tokens, rank, at, best = rows[go], tokens[go], rank[go], at[go], best[go]
                line = np.arange(len(rows))
                if not len(rows):
                    break
            n, width = tokens.shape
            tokens[line, at] = self.made[best]
            keep = np.ones((n, width), bool)
            keep[line, at + 1] = False
            tokens = tokens[keep].reshape(n, width - 1)
            keep = np.ones((n, width - 1), bool)
            keep[line, at] = False
            rank = rank[keep].reshape(n, width - 2)
            if width > 2:
                left, right = np.flatnonzero(at > 0), np.flatnonzero(at < width - 2)
                rank[left, at[left] - 1] = self._ranks(tokens[left, at[left] - 1], tokens[left, at[left]])
                rank[right, at[right]] = self._ranks(tokens[right, at[right]], tokens[right, at[right] + 1])
        return out

    def _plain(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of plain words, and how many each has."""
        text = "\n".join(words).lower()
        code = np.frombuffer(text.encode("utf-32-le"), np.uint32)
        kind = self.kind[code]
        word = np.cumsum(code == 10)
        # a run starts where the class changes, and at every digit
        cut = np.concatenate([[True], kind[1:] != kind[:-1]]) | (kind == _DIGIT)
        first = np.flatnonzero(cut)
        first = first[kind[first] != _SPACE]
        edge = np.flatnonzero(np.concatenate([cut, [True]]))
        end = edge[np.searchsorted(edge, first, "right")]
        size = 1 + (code >= 0x80) + (code >= 0x800)
        at = np.concatenate([[0], np.cumsum(size)])
        raw = np.frombuffer(text.encode(), np.uint8)
        start, length = at[first], at[end] - at[first]
        count = np.zeros(len(first), np.int64)
        parts = []
        for n in np.unique(length).tolist():
            rows = np.flatnonzero(length == n)
            for mine, ids in self._merged(raw[start[rows][:, None] + np.arange(n)]):
                count[rows[mine]] = ids.shape[1]
                parts.append((rows[mine], ids))
        begin = np.concatenate([[0], np.cumsum(count)])
        flat = np.zeros(begin[-1], np.uint32)
        for rows, ids in parts:
            flat[begin[rows][:, None] + np.arange(ids.shape[1])] = ids
        per_word = np.bincount(word[first], count, len(words)).astype(np.int64) if len(first) else np.zeros(len(words), np.int64)
        return flat, per_word

    def _tokenize(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        ids = [e.ids for e in self.tok.encode_batch(texts, add_special_tokens=False)]
        flat = np.array([v for x in ids for v in x], np.uint32)
        return flat, np.array([len(x) for x in ids], np.int64)

    def _words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of distinct words, and the place of each word's first id, with the end."""
        code = np.frombuffer("\n".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
        edge = np.concatenate([[-1], np.flatnonzero(code == 10), [len(code)]])
        odd = (code >= _HIGH) | (code == ord("'")) | (code == ord("İ"))
        odd[:-1] |= (code[:-1] == ord("<")) & (code[1:] == ord("|"))
        plain = np.diff(edge) - 1 <= _LONG
        plain[np.searchsorted(edge, np.flatnonzero(odd)) - 1] = False
        if plain.all():
            flat, count = self._plain(words) if words else (np.zeros(0, np.uint32), np.zeros(0, np.int64))
            return flat, np.concatenate([[0], np.cumsum(count)])
        count, start = np.zeros(len(words), np.int64), np.zeros(len(words), np.int64)
        flats, base = [], 0
        for rows, run in ((np.flatnonzero(plain), self._plain), (np.flatnonzero(~plain), self._tokenize)):
            if len(rows):
                flat, n = run([words[i] for i in rows.tolist()])
                count[rows], start[rows] = n, base + np.cumsum(n) - n
                flats.append(flat)
                base += len(flat)
        flat = np.concatenate(flats)
        edge = np.concatenate([[0], np.cumsum(count)])
        return flat[np.repeat(start - edge[:-1], count) + np.arange(edge[-1])], edge

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """texts: an Arrow array of strings without nulls."""
        if not self.by_word:
            flat, count = self._tokenize(texts.to_pylist())
            return flat, np.concatenate([[0], np.cumsum(count)])
        split = pc.ascii_split_whitespace(texts)
        edge = split.offsets.to_numpy().astype(np.int64)
        edge -= edge[0]
        coded = split.flatten().dictionary_encode()
        which = coded.indices.to_numpy()
        flat, start = self._words(coded.dictionary.to_pylist())
        count = np.diff(start)[which]
        last = np.concatenate([[0], np.cumsum(count)])
        kind = np.int32 if last[-1] < 1 << 31 and len(flat) < 1 << 31 else np.int64
        place = np.repeat((start[which] - last[:-1]).astype(kind), count)
        place += np.arange(last[-1], dtype=kind)
        return flat[place], last[edge]


def _is_known(spec: dict) -> bool:
    model, normal, cut = spec.get("model", {}), spec.get("normalizer") or {}, spec.get("pre_tokenizer") or {}
    odd = ("dropout", "unk_token", "continuing_subword_prefix", "ignore_merges", "byte_fallback", "fuse_unk")
    if model.get("type") != "BPE" or model.get("end_of_word_suffix") != _END or any(model.get(k) for k in odd):
        return False
    if [n.get("type") for n in normal.get("normalizers", [])] != _STEPS or normal["normalizers"][1].get("pattern") != {"Regex": r"\s+"}:
        return False
    steps = cut.get("pretokenizers", [])
    if [s.get("type") for s in steps] != ["Split", "ByteLevel"] or steps[0].get("pattern") != {"Regex": _PATTERN}:
        return False
    marked = all("<|" in t["content"] for t in spec.get("added_tokens", []))
    return marked and steps[0].get("invert") is True and not steps[1].get("add_prefix_space") and steps[1].get("use_regex") is False
