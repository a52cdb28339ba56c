"""Regions above their bound, whose parts have other first members than the region has pivots."""

import random

import numpy as np
import pyarrow as pa
import pytest

pytest.importorskip("trifactor.llm")
from trifactor.llm import ngram_join  # noqa: E402
from trifactor.llm.words import shingle_sets  # noqa: E402

MEMBERS, BOUND = 60, 24


def sets_of(texts):
    return list(shingle_sets(pa.array(texts)))


def firsts(cls):
    return set(cls[np.argsort(ngram_join.mix(cls.view(np.uint64)), kind="stable")[: ngram_join.PIVOTS]].tolist())


def word(r):
    return "".join(r.choice("abcdefghijklmnop") for _ in range(8))


def with_front(r, passage, n):
    """Texts of seven shingles with ``passage`` at the end, whose shingle stands in front."""
    (key,) = sets_of([passage])[0]
    found = []
    while len(found) < n:
        tried = [" ".join([word(r) for _ in range(6)]) + " " + passage for _ in range(200)]
        found += [t for t, own in zip(tried, sets_of(tried), strict=True) if key in own[:2]]
    return found[:n]


def linked_pair(r):
    """Two texts at 6/8 whose front sets share one shingle only, and the words of that shingle."""
    while True:
        words = [word(r) for _ in range(11)]
        texts = [" ".join(words), " ".join([word(r), *words[1:]])]
        a, b = sets_of(texts)
        both = np.intersect1d(a[:2], b[:2])
        if len(both) == 1 and both[0] < np.uint64(1 << 61):
            for k in range(7):
                passage = " ".join(words[k : k + 5])
                if sets_of([passage])[0][0] == both[0]:
                    return texts, passage


def test_links_of_the_first_members_of_a_part(spark, monkeypatch):
    monkeypatch.setattr(ngram_join, "REGION", BOUND)
    monkeypatch.setattr(ngram_join, "frequent_shingles", lambda docs, bits: (np.zeros(0, np.uint64), np.zeros(0, np.int64)))
    r = random.Random(3)
    while True:
        pair, passage = linked_pair(r)
        texts = pair + with_front(r, passage, MEMBERS - 2)
        cls = np.array([ngram_join.class_of(own)[0] for own in sets_of(texts)])
        a, b = cls[:2].tolist()
        order = np.sort(cls)
        half = [order[k : k + BOUND // 2] for k in range(0, MEMBERS, BOUND // 2)]
        parts = [np.concatenate([x, y]) for i, x in enumerate(half) for y in half[:i]]
        parts = [p for p in parts if a in p and b in p]
        if {a, b}.isdisjoint(firsts(order)) and all({a, b} & firsts(p) for p in parts):
            break
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    group = {x.doc_id: x.component_id for x in ngram_join.similar_documents(docs).collect()}
    assert group == {0: 0, 1: 0} | {k: k for k in range(2, MEMBERS)}
