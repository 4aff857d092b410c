"""Altered copies of licences against exact containment over all windows."""

import random

import pytest

from detour.llm import licences
from detour.llm.licence_texts import WHOLE


def shingles(w, size):
    return {tuple(w[i: i + size]) for i in range(len(w) - size + 1)}


def exact(text, templates):
    """The templates of which some window of the operator's geometry holds enough, by exhaustion."""
    w, found = licences.words_of(text), set()
    for name, t in templates.items():
        tw = licences.words_of(t)
        size, step = min(5, len(tw)), max(1, len(tw) // 8)
        want = shingles(tw, size)
        for start in range(0, max(1, len(w)), step):
            if len(want & shingles(w[start: start + len(tw) + step - 1], size)) >= licences.CONTAINMENT * len(want):
                found.add(name)
                break
    return found


def test_recall_on_altered_copies(spark):
    rng = random.Random(4)
    rows = []
    for name, text in licences.TEMPLATES.items():
        for k in range(25):
            w = text.split()
            for _ in range(rng.randint(0, max(1, len(w) // 25))):
                w[rng.randrange(len(w))] = rng.choice(["the", "our", "code", "x"])
            before = [rng.choice(["lorem", "ipsum", "dolor", "sit"]) for _ in range(rng.randint(0, 60))]
            rows.append((len(rows), " ".join([*before, *w, *before[::-1]])))
    got = {(r.doc_id, r.licence) for r in licences.scan(spark.createDataFrame(rows, "doc_id long, text string").repartition(4)).collect()}
    want = {(i, n) for i, t in rows for n in exact(t, licences.TEMPLATES)}
    assert len(want) > 300 and not got - want
    assert len(got & want) >= 0.99 * len(want)
    # whole texts are among them
    assert len({n for _, n in got} & set(WHOLE)) == len(WHOLE)


def test_templates_are_checked_when_given(spark):
    docs = spark.createDataFrame([(1, "feel free to do with this code as you please and share")], "doc_id long, text string")
    assert licences.scan(docs, {"own": "feel free to do with this code as you please"}).count() == 1
    with pytest.raises(ValueError):
        licences.scan(docs, {"blank": " ... "})
