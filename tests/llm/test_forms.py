"""Page text and quality scores against plain restatements."""

import random
import time

import numpy as np
import pytest

from typedcensus.llm import html, quality


class Page:
    """A random page together with the words that a reader sees, in order."""

    def __init__(self, seed):
        self.rnd, self.n, self.seen = random.Random(seed), 0, []

    def word(self, shown):
        self.n += 1
        if shown:
            self.seen.append(f"w{self.n}")
        return f"w{self.n}"

    def inline(self, shown):
        kind = self.rnd.randrange(8)
        if kind == 0:
            return f"<b>{self.word(shown)}</b>"
        if kind == 1:
            return f"<textarea> {self.word(shown)}</textarea>"
        if kind == 2:
            a, b, c = self.word(False), self.word(shown), self.word(False)
            return f"<select><option>{a}<option selected>{b}<option>{c}</select>"
        if kind == 3:
            return f"<svg><title>{self.word(False)}</title><text>{self.word(shown)}</text></svg>"
        if kind == 4:
            return f"<input value='{self.word(shown)}'><input type=hidden value={self.word(False)}>"
        if kind == 5:
            return f"<script>{self.word(False)}</script><!-- {self.word(False)} -->{self.word(shown)}"
        return f" {self.word(shown)} "

    def block(self, depth, shown):
        inner = lambda s=shown: "".join(self.block(depth - 1, s) for _ in range(self.rnd.randint(1, 3))) if depth else self.inline(s)
        kind = self.rnd.randrange(11)
        if kind == 0:
            return "<ul>" + "".join(f"<li>{inner()}" for _ in range(3)) + "</ul>"
        if kind == 1:
            return "<table>" + "".join("<tr>" + "".join(f"<td>{self.inline(shown)}" for _ in range(3)) for _ in range(2)) + "</table>"
        if kind == 2:
            return f"<div hidden>{inner(False)}</div>"
        if kind == 3:
            return f"<div style='display : none'>{inner(False)}</div>"
        if kind == 4:
            return f"<details><summary>{self.inline(shown)}</summary>{inner(False)}</details>"
        if kind == 5:
            return f"<details open><summary>{self.inline(shown)}</summary>{inner()}</details>"
        if kind == 6:
            return f"<blockquote>{inner()}</blockquote>"
        if kind == 7:
            return f"<div aria-hidden=true>{inner()}</div><dialog>{inner(False)}</dialog>"
        if kind == 8:
            return f"<p>{self.inline(shown)}"
        return f"<div>{inner()}</div>"


@pytest.mark.parametrize("seed", range(60))
def test_a_page_shows_its_words_in_order(seed):
    page = Page(seed)
    text = html.page_text("<html><body>" + "".join(page.block(3, True) for _ in range(3)))
    assert [w for w in text.split() if w != "-"] == page.seen


DEEP = {
    "div": "<div>" * 100_000 + "x",
    "p in button": "<p><button>" + "<div>" * 50_000 + "x",
    "cells": "<div>" * 30_000 + "<td>" * 30_000 + "x",
    "end tags": "<x><table><td>" + "<div>" * 30_000 + "</x>" * 30_000 + "y",
    "lists": "<ul><li>x" * 30_000,
    "quotes": "<blockquote>y" * 30_000,
    "tables": "x<table><tr><td>" * 10_000,
    "wide cell": "<table><tr><td>" + "a" * 50_000 + "<td>b" + "<tr><td>c<td>d" * 5_000 + "</table>",
    "wide spans": "<table>" + "<tr><td colspan=1000>x<td>y" * 5_000 + "</table>",
    "attributes": "<a " + "b=c " * 100_000 + ">z",
}


@pytest.mark.parametrize("name", DEEP)
def test_work_and_text_are_in_proportion_to_the_page(name):
    began = time.process_time()
    text = html.page_text(DEEP[name])
    assert time.process_time() - began < 20 and len(text) < 40 * len(DEEP[name])


def plain_features(text):
    """Word and mark runs of ASCII texts, one at a time."""
    kinds = [0 if c in " \t\n\r\x0b\x0c" else 1 if c.isalnum() or c == "_" else 2 for c in text]
    tokens, at = [], 0
    while at < len(text):
        to = at
        while to < len(text) and kinds[to] == kinds[at]:
            to += 1
        if kinds[at]:
            tokens.append((text[at:to], kinds[at]))
        at = to
    words = [t for t, _ in tokens]
    n = len(words) or 1
    facts = [
        sum(any(c.isupper() for c in t) and not any(c.islower() for c in t) for t in words) / n,
        sum(k == 2 for _, k in tokens) / n,
        sum(t.isdigit() for t in words) / n,
        1 - len(set(words)) / n,
        text.count("\n") / n,
    ]
    coarse = [min(20, int(20 * f + 0.5)) for f in facts] + [n.bit_length() - 1, min(20, len(text) // n)]
    return set(words) | set(zip(words, words[1:])) | {("fact", k, v) for k, v in enumerate(coarse)}


def plain_margins(texts, labels, cost=0.1, least=3):
    """Naive Bayes scaled hinge-loss margins; the dual problem by projected gradient steps, one variable at a time in plain order."""
    found = [plain_features(t) for t in texts]
    names = sorted({f for s in found for f in s}, key=str)
    names = [f for f in names if sum(f in s for s in found) >= least]
    x = np.array([[float(f in s) for f in names] for s in found])
    y = np.array([1.0 if q else -1.0 for q in labels])
    p = (x[y > 0].sum(axis=0) + 1) / ((y > 0).sum() + 2)
    q = (x[y < 0].sum(axis=0) + 1) / ((y < 0).sum() + 2)
    z = np.hstack([x * np.log(p / q), np.ones((len(x), 1))]) * y[:, None]
    gram, alpha = z @ z.T, np.zeros(len(x))
    for _ in range(3000):
        for i in range(len(x)):
            alpha[i] = min(max(alpha[i] - (gram[i] @ alpha - 1) / gram[i, i], 0), cost)
    return (z @ (alpha @ z)) * y


def test_scores_are_those_of_a_plain_model():
    rnd = random.Random(6)
    pool = [["Fine", "clear", "words", "and", "GOOD", "style", "12"], ["spam!!", "$$", "BUY", "now", "words", "99", "xx"]]
    labels = [rnd.randrange(2) for _ in range(80)]
    texts = [" ".join(rnd.choices(pool[1 - q] + pool[rnd.randrange(2)], k=rnd.randint(3, 40))) + "\n" * rnd.randrange(4) for q in labels]
    model = quality.fit(texts, labels, rounds=4000)
    got = [(np.log(s / (1 - s)) - model.shift) / model.slope for s in map(model.score, texts)]
    assert np.allclose(got, plain_margins(texts, labels), atol=0.05)


def test_features_are_those_of_plain_text():
    rnd = random.Random(8)
    texts = ["", "one", "A b", "X-1 y!! y!! 22\n\nQ_r", *("".join(rnd.choices("aB1 _-.\n\t", k=60)) for _ in range(40))]
    row, feature = quality.row_features(*quality._bytes(texts))
    want = [plain_features(t) for t in texts]
    assert np.bincount(row, minlength=len(texts)).tolist() == [len(w) for w in want]
    # equal features have equal hashes, different ones different hashes
    together = [set(feature[row == i].tolist()) for i in range(len(texts))]
    for i in range(len(texts)):
        for j in range(len(texts)):
            assert len(together[i] & together[j]) == len(want[i] & want[j])


def test_held_out_accuracy(spark):
    """The query's model on the held-out fifth of a given table."""
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    got = quality.quality_scores(docs, labels).where("held_out").join(labels, "doc_id").select("quality", "predicted").collect()
    assert len(got) > 30 and np.mean([r.quality == r.predicted for r in got]) > 0.95
