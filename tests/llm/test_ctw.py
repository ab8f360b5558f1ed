import collections
import functools
import math
import zlib

import numpy as np
import pytest

from setcontain.llm import ctw as c

from .util import awkward, docs, prose


def _tokens(text):
    return (text or "").encode().lower().split() + [b" "]


def _held(i):
    return i is not None and zlib.crc32(str(i).encode()) % 7 == 2


class Tree:
    """The context tree by recursion over bytes."""

    def __init__(self, texts):
        self.at = collections.defaultdict(lambda: [0, 0])
        self.children = collections.defaultdict(set)
        for near, byte in (x for t in texts for x in self.coded(t)):
            node = 1
            for k in range(7, -1, -1):
                bit = byte >> k & 1
                for depth in range(c.DEPTH + 1):
                    self.at[near[:depth], node][bit] += 1
                    if depth:
                        self.children[near[: depth - 1], node].add(near[:depth])
                node = 2 * node + bit

    @staticmethod
    def coded(text):
        data = b"\n" * c.DEPTH + (text or "").encode().lower() + b"\xff"
        return [(data[i - c.DEPTH : i][::-1], data[i]) for i in range(c.DEPTH, len(data))]

    def own(self, key):
        z, o = self.at.get(key, (0, 0))
        return math.lgamma(z + 0.5) + math.lgamma(o + 0.5) - 2 * math.lgamma(0.5) - math.lgamma(z + o + 1)

    @functools.cache
    def below(self, near, node):
        return sum(self.weighted(x, node) for x in self.children.get((near, node), ()))

    @functools.cache
    def weighted(self, near, node):
        own = self.own((near, node))
        return own if len(near) == c.DEPTH else float(np.logaddexp(own, self.below(near, node))) - math.log(2)

    @functools.cache
    def one(self, near, node, depth=0):
        z, o = self.at.get((near[:depth], node), (0, 0))
        mine = (o + 0.5) / (z + o + 1)
        if depth == c.DEPTH:
            return mine
        own = self.own((near[:depth], node))
        share = math.exp(own - float(np.logaddexp(own, self.below(near[:depth], node))))
        return share * mine + (1 - share) * self.one(near, node, depth + 1)

    def score(self, text):
        total = 0.0
        for near, byte in self.coded(text):
            node = 1
            for k in range(7, -1, -1):
                bit, p = byte >> k & 1, self.one(near, node)
                total += math.log10(p if bit else 1 - p)
                node = 2 * node + bit
        return total


@pytest.mark.parametrize("sizes", [(5, 300, 40, 60), (100_000, 32 << 20, 1 << 20, 200_000)])
def test_scores_equal_brute_force(spark, monkeypatch, sizes):
    """Every text, the very long ones too; small sizes cut the work into many chunks, pieces and groups of subtrees."""
    for name, size in zip(("HEAD_WORDS", "CHUNK", "PIECE", "GROUP"), sizes, strict=True):
        monkeypatch.setattr(c, name, size)
    rows = awkward() + [(100 + i, prose(i, 40)) for i in range(20)]
    train = [t for i, t in rows if not _held(i)]
    counts = collections.Counter(w for t in train for w in _tokens(t))
    n, v = sum(counts.values()), len(counts)
    tree = Tree(train)
    got = c.score_documents(docs(spark, rows).withColumnRenamed("lang", "score")).collect()
    assert len(got) == len(rows)
    texts = dict(rows)
    want = {t: tree.score(t) for t in set(texts.values())}
    for r in got:
        tokens = _tokens(texts[r["doc_id"]])
        assert r["held_out"] == _held(r["doc_id"]) and r["train_tokens"] == n
        assert (r["n_tokens"], r["n_known"]) == (len(tokens), sum(t in counts for t in tokens))
        assert r["base_score"] == pytest.approx(sum(math.log10((counts[t] + 1) / (n + v + 1)) for t in tokens))
        assert r["score"] == pytest.approx(want[texts[r["doc_id"]]], rel=1e-5)


def test_probabilities_add_up():
    """Over all 256 bytes in any context, seen or not."""
    r = np.random.default_rng(0)
    contexts = r.integers(97, 100, (300, c.DEPTH))
    seen = np.unique(np.ravel_multi_index((*contexts.T, r.integers(97, 123, 300)), (256,) * (c.DEPTH + 1)))
    some = np.unique(seen >> 8)[:3]
    every = np.unique(np.r_[seen, (some[:, None] << 8 | np.arange(256)).ravel()])
    n = np.where(np.isin(every, seen), r.integers(1, 50, len(every)), 0)
    mixed, _ = c.weigh_subtrees(every, n, c.DEPTH, 0)
    p = mixed.prod(1)
    for context in some:
        assert p[every >> 8 == context].sum() == pytest.approx(1)


def test_large_counts():
    got = c.log_estimate(np.array([0, 5, 10**9]), np.array([0, 7000, 3 * 10**9]))
    want = [math.lgamma(z + 0.5) + math.lgamma(o + 0.5) - 2 * math.lgamma(0.5) - math.lgamma(z + o + 1) for z, o in [(0, 0), (5, 7000), (10**9, 3 * 10**9)]]
    assert got == pytest.approx(want, rel=1e-9)


def test_no_training_rows_and_empty(spark):
    assert c.score_documents(docs(spark, [])).count() == 0
    held = next(i for i in range(100) if _held(i))
    (row,) = c.score_documents(docs(spark, [(held, "abc")])).collect()
    assert row["train_tokens"] == 0 and row["n_known"] == 0 and row["score"] == pytest.approx(-4 * math.log10(256), rel=1e-4)


def test_held_out_texts_cost_less_than_by_words(spark, small):
    """Code length per byte of texts that the model hasn't seen, against the base score's."""
    got = c.op7_ctw(spark, small.replace("sf0.001", "sf0.1")).where("held_out").toPandas()
    n_bytes = -got["score"] * math.log2(10) / got["bits_per_byte"]
    model, base = (-got[x].sum() * math.log2(10) / n_bytes.sum() for x in ("score", "base_score"))
    assert model < base - 0.05 and (got["score"] > got["base_score"]).mean() > 0.8
