"""The pipeline's stages, one by one, against plain restatements on their own inputs."""

import collections
import re

import corpus_pipeline as pipeline
import pytest

from typedcensus.llm import near, quality
from typedcensus.llm.queries import VOCABULARY, table

from .plain import LOWER, jaccard, removed_by_force, shingles

SMALL = "/root/testdata/sf0.001"


def stage(spark, number, docs):
    name, run = pipeline.STAGES[number]
    return pipeline.materialise(run(spark, docs, SMALL), f"test-{name}")


@pytest.fixture(scope="module")
def documents(spark):
    return table(spark, SMALL, "documents")


@pytest.fixture(scope="module")
def outputs(spark, documents):
    docs, out = documents, {}
    for number, (name, _) in enumerate(pipeline.STAGES):
        out[name] = (docs, stage(spark, number, docs))
        docs = out[name][1]
    return out


def rows(df):
    return {r.doc_id: r.text for r in df.select("doc_id", "text").collect()}


def test_stages_keep_the_columns(outputs):
    assert [*outputs] == ["quality", "line_dedup", "near_dedup", "decontamination", "tokens"]
    for name, (given, out) in outputs.items():
        assert 0 < out.count() <= given.count()
        assert name == "tokens" or out.columns == given.columns


def test_quality_drops_what_the_model_rejects(spark, outputs):
    given, out = outputs["quality"]
    model = quality.learn(given, table(spark, SMALL, "labels"))
    want = {i: t for i, t in rows(given).items() if model.score(t or "") >= 0.3}
    assert rows(out) == want


def test_line_dedup_drops_similar_lines(outputs):
    given, out = outputs["line_dedup"]
    before = rows(given)
    order = sorted(before)
    gone = removed_by_force([before[i] for i in order])
    want = {}
    for place, i in enumerate(order):
        left = "\n".join(x for j, x in enumerate((before[i] or "").split("\n")) if j not in gone.get(place, []))
        if not gone.get(place) or left.strip(" \t\n\r\x0b\f"):
            want[i] = left if gone.get(place) else before[i]
    assert rows(out) == want
    assert all(r.n_chars == len(r.text) for r in out.collect() if r.text)


def test_near_dedup_keeps_one_of_each_class(outputs):
    given, out = outputs["near_dedup"]
    before = rows(given)
    sets = {i: shingles(t) for i, t in before.items()}
    label = {i: i for i in before}
    owners = collections.defaultdict(list)
    for i, s in sets.items():
        for x in s:
            owners[x].append(i)
    links = {(i, j) for own in owners.values() for i in own for j in own if i < j and 5 * min(len(sets[i]), len(sets[j])) >= 4 * max(len(sets[i]), len(sets[j]))}
    links = [(i, j) for i, j in links if jaccard(sets[i], sets[j]) >= 0.8]
    links += [(i, j) for i in before for j in before if i < j and (before[i] or "") == (before[j] or "")]
    for _ in before:
        for i, j in links:
            label[i] = label[j] = min(label[i], label[j])
    assert rows(out) == {i: before[i] for i in set(label.values())}


def test_decontamination_drops_documents_with_a_window(spark, outputs):
    given, out = outputs["decontamination"]
    pattern = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    split = lambda t: pattern.findall((t or "").translate(LOWER))
    windows = collections.defaultdict(set)
    for r in table(spark, SMALL, "benchmark").collect():
        w = split(r.text)
        n = min(10, len(w))
        if n:
            windows[n] |= {tuple(w[j : j + n]) for j in range(len(w) - n + 1)}

    def shares(text):
        w = split(text)
        return any(tuple(w[j : j + n]) in found for n, found in windows.items() for j in range(len(w) - n + 1))

    before = rows(given)
    assert rows(out) == {i: t for i, t in before.items() if not shares(t)}


def test_tokens_are_the_librarys(outputs):
    tokenizers = pytest.importorskip("tokenizers")
    reference = tokenizers.Tokenizer.from_file(VOCABULARY)
    reference.no_truncation()
    reference.no_padding()
    given, out = outputs["tokens"]
    before = rows(given)
    got = {r.doc_id: r.ids for r in out.collect()}
    assert got == {i: reference.encode(t or "", add_special_tokens=False).ids for i, t in before.items()}


ODD = [(1, None, 0), (None, "", 0), (None, "", 0), (2, "one line\none line", 17), (2, "one line\none line", 17), (2, "another text of that id", 23), (None, "no id but words", 15), (3, "word " * 30_000, 150_000)]


@pytest.mark.parametrize("number", range(5))
def test_stages_take_odd_tables(spark, number):
    """Nulls, repeated rows and ids, one very long text, clashing columns; and no rows at all."""
    schema = "doc_id long, text string, n_chars long, score string, removed string, kept_id long, key int, node string, row int"
    docs = spark.createDataFrame([(*r, "s", "r", 9, 8, "n", 7) for r in ODD], schema)
    out = pipeline.STAGES[number][1](spark, docs, SMALL)
    if number < 4:
        assert out.columns == docs.columns
        assert all((r.score, r.removed, r.kept_id, r.key, r.node, r.row) == ("s", "r", 9, 8, "n", 7) for r in out.collect())
    counts = collections.Counter((r.doc_id, r.text if number < 4 else r.n_tokens) for r in out.collect())
    if number == 1:
        assert counts == {(1, None): 1, (None, ""): 2, (2, "one line"): 1, (2, "another text of that id"): 1, (None, "no id but words"): 1, (3, "word " * 30_000): 1}
    if number == 2:
        assert counts == {(1, None): 1, (2, "one line\none line"): 1, (2, "another text of that id"): 1, (None, "no id but words"): 1, (3, "word " * 30_000): 1}
    if number == 3:
        assert counts == collections.Counter((i, t) for i, t, _ in ODD)
    if number == 4:
        assert sum(counts.values()) == len(ODD)
    empty = pipeline.STAGES[number][1](spark, docs.limit(0), SMALL)
    assert empty.count() == 0


def test_near_duplicates_are_met_at_a_depth_that_no_sample_sets(spark, documents, monkeypatch):
    used, kept = [], near.prefix_links
    monkeypatch.setattr(near, "prefix_links", lambda forest, depth: (used.append(depth), kept(forest, depth))[1])
    stage(spark, 2, documents.limit(40))
    assert used == [near.depth_for(0.8, 16, near.DEPTH, 0.998)]
