"""Each operator against a plain restatement of it, on small tables with nulls, ties, repeats and clashing columns."""

import collections
import gzip
import hashlib
import random
import re

import duckdb
import numpy as np
import pandas as pd
import pytest

from typedcensus.llm import bpe, chat, components, decontaminate, fingerprints, html, lines, near, quality, verify, warc
from typedcensus.llm.queries import VOCABULARY

from .plain import LOWER, jaccard, removed_by_force, shingles

def texts(seed=1, n=40):
    """Random texts with exact copies, near copies, short, empty and null ones."""
    rnd = random.Random(seed)
    words = [f"w{i}é" if i % 7 == 0 else f"w{i}" for i in range(300)]
    out = [" ".join(rnd.choices(words, k=rnd.randint(20, 120))) for _ in range(n)]
    for i in range(0, n, 4):
        w = out[i].split(" ")
        w[rnd.randrange(len(w))] = "changed"
        out.append(" ".join(w))
        out.append(out[i])
    return out + ["", None, " \n\t ", "one", "one two three", "ONE two three", "one two three"]


def frame(spark, values, start=0):
    return spark.createDataFrame([(i + start, t, "n", 7, "k") for i, t in enumerate(values)], "doc_id long, text string, node string, n int, key string")


@pytest.fixture(scope="module")
def docs(spark):
    return frame(spark, texts()).cache()


def test_fingerprints(spark, docs):
    values = texts()
    got = {r.doc_id: r for r in fingerprints.edited_fingerprints(docs).collect()}
    assert len(got) == len(values)
    ids = sorted(got, reverse=True)
    errors = []
    for i, after in zip(ids, ids[1:] + ids[:1]):
        text, other = values[i] or "", values[after] or ""
        third = len(text) // 3
        edited = text[: len(text) - third] + other[:third]
        assert got[i].n_chars == len(text)
        assert got[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        errors += [abs(got[i].near_edited - jaccard(shingles(text), shingles(edited))), abs(got[i].near_next - jaccard(shingles(text), shingles(other)))]
        assert 0 <= got[i].near_edited <= 1 and 0 <= got[i].near_next <= 1
    assert np.mean(errors) < 0.05 and max(errors) < 0.25
    same = collections.defaultdict(set)
    for i, t in enumerate(values):
        same[t or ""].add(got[i].fingerprint)
    assert all(len(v) == 1 for v in same.values())


def test_fingerprint_tables_of_no_and_one_row(spark):
    assert fingerprints.edited_fingerprints(frame(spark, [])).count() == 0
    assert fingerprints.edited_fingerprints(frame(spark, ["a b c d e f g"])).first().near_next == 1.0
    assert fingerprints.edited_fingerprints(spark.createDataFrame([(None, "a"), (None, "a"), (1, None)], "doc_id long, text string")).count() == 3


def conversations():
    rows = []
    say = [("user", f"t{i}") if i % 2 == 0 else ("assistant", f"t{i}") for i in range(600)]
    for conv, n in ((1, 2), (2, 4), (3, 4), (4, 600), (5, 257), (6, 1)):
        rows += [(conv, i, *say[i]) for i in range(n)]
    rows += [(7, 0, "user", "t0"), (7, 1, "assistant", "other"), (8, 0, None, None), (9, None, "user", "x"), (None, 0, "user", "no id"), (7, 1, "assistant", "other"), (10, 0, "user", "t0"), (10, 0, "user", "again")]
    return rows


def test_chat_collapse(spark):
    rows = conversations()
    got = chat.collapse_and_render(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    con = duckdb.connect()
    con.register("conversations", pd.DataFrame(rows, columns=["conv_id", "turn", "role", "text"]).astype({"conv_id": "Int64", "turn": "Int64"}))
    want = con.execute(chat.ORACLE).fetchall()
    assert sorted(map(tuple, got.collect()), key=str) == sorted(want, key=str)
    assert {r.conv_id for r in got.collect()} >= {4, 7, None}
    assert chat.collapse_and_render(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0


def test_html():
    page = html.page_text
    assert page("<p>one<p>two") == "one\n\ntwo"
    assert page("<ul><li>a<li>b<ul><li>c</ul></ul>") == "- a\n- b\n  - c"
    assert page("<ol start=3><li>x</li><li>y</li></ol>") == "3. x\n4. y"
    assert page("<table><tr><td>a<td>bb<tr><th>ccc<td>d</table>") == "a    bb\nccc  d"
    assert page("<td>loose") == "loose" and page(None) == "" and page("") == ""
    assert page("a<script>x</script><style>y</style><div hidden>z</div><i style='display: none'>q</i><b>c</b>") == "ac"
    assert page("<div style='visibility:hidden'>a<b style='visibility:visible'>b</b></div>") == "b"
    assert page("x &amp; y&nbsp;z<br>w") == "x & y z\nw"
    assert page("<pre>a\n  b</pre>") == "a\n  b"
    assert page("<div>" * 20_000 + "deep") == "deep"
    assert page("<!-- c --><!doctype html>t<p") == "t"


def test_html_table(spark):
    rows = [(1, None, "u"), (None, "<p>a", "v"), (1, "<p>b", "w")]
    got = html.extract_text(spark.createDataFrame(rows, "page_id long, html string, text string")).collect()
    assert sorted(((r.page_id, r.text, r.n_chars) for r in got), key=str) == sorted([(1, "", 0), (None, "a", 1), (1, "b", 1)], key=str)


def test_warc_round_trip(spark):
    big = "<p>" + "é" * 900
    rows = [(1, "http://a/1", big), (2, "http://a/ 2\r\nX: y", big), (3, None, big), (4, "u", "small"), (5, "u", "small"), (6, "u", None), (6, "u", None), (7, "u", "x\r\n\r\nWARC/1.1\r\n" * 100)]
    got = warc.archive_round_trip(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    con = duckdb.connect()
    con.register("pages", pd.DataFrame(rows, columns=["page_id", "url", "html"]))
    assert sorted(map(tuple, got), key=str) == sorted(con.execute(warc.ORACLE).fetchall(), key=str)
    assert {r.page_id: r.refers_to for r in got if r.record_type == "revisit"} == {1: 3, 2: 3}
    assert warc.archive_round_trip(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_warc_members_are_single_records(tmp_path):
    data = [warc.record(i, "http://x", b"p" * i, hashlib.sha1(b"p" * i).hexdigest(), "response", None) for i in range(5)]
    whole = gzip.compress(b"".join(data[:3])) + gzip.compress(b"".join(data[3:]))
    (tmp_path / "a").write_bytes(whole)
    with warc.open_file(str(tmp_path / "a"), "rb") as f:
        assert [d for _, d in warc.records(warc.inflate(f))] == data
    assert gzip.decompress(warc.member(data[2])) == data[2]


def test_quality(spark):
    rnd = random.Random(2)
    good = [" ".join(rnd.choices(["the", "cat", "sat", "on", "mats"], k=30)) for _ in range(120)]
    bad = [" ".join(x + "$$$" for x in rnd.choices(["the", "cat", "sat", "on", "mats"], k=30)) for _ in range(60)]
    rows = [(i, t) for i, t in enumerate(good + bad)] + [(None, "the cat"), (500, None), (501, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 120)) for i in range(180)] + [(3, 0), (None, 1), (7, None)], "doc_id long, quality int")
    got = quality.quality_scores(docs, labels).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got)
    assert all(r.held_out == quality.held_out(r.doc_id) for r in got if r.doc_id is not None)
    right = [r.predicted == int(r.doc_id < 120) for r in got if r.doc_id is not None and r.doc_id < 180 and r.held_out]
    assert right and np.mean(right) > 0.95
    assert quality.fit(["a"], [1]).score("b") > 0.5


def test_dual_coordinate_descent_separates():
    rows = [np.array([0, 2]), np.array([0]), np.array([1, 2]), np.array([1])]
    y = np.array([1.0, 1.0, -1.0, -1.0])
    w, b = quality.dual_coordinate_descent(rows, np.ones(3), y, 1.0, 100, 1)
    assert all(np.sign(w[r].sum() + b) == s for r, s in zip(rows, y))


def test_bpe(spark):
    tokenizers = pytest.importorskip("tokenizers")
    reference = tokenizers.Tokenizer.from_file(VOCABULARY)
    values = ["", None, "Hello  world's 12½ ", "a<|endoftext|>b", "​zz \U0001f600 x\x1c\x85 y", "é" * 300, "ab" * 2000, "\n\n  \t x"]
    got = bpe.encode_documents(frame(spark, values), VOCABULARY).collect()
    for r in got:
        ids = reference.encode(values[r.doc_id] or "", add_special_tokens=False).ids
        assert r.ids == ids and r.n_tokens == len(ids)
        assert r.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(reference.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    assert len(got) == len(values)


def line_texts():
    rnd = random.Random(5)
    words = [f"v{i}" for i in range(60)]
    pool = [" ".join(rnd.sample(words, rnd.randint(1, 14))) for _ in range(60)]
    pool += [" ".join(f"long{i}" for i in range(120)), " ".join(f"long{i}" for i in range(4, 122))]
    out = []
    for _ in range(50):
        chosen = rnd.choices(pool, k=rnd.randint(1, 6))
        for i, line in enumerate(chosen):
            if rnd.random() < 0.4:
                w = line.split(" ")
                w[rnd.randrange(len(w))] = rnd.choice(words)
                chosen[i] = " ".join(w)
        out.append("\n".join(chosen))
    return [*out, "", None, "\n", "\n\na b c d\n"]


def test_line_dedup(spark):
    values = line_texts()
    got = {r.doc_id: r for r in lines.repeated_lines(frame(spark, values)).collect()}
    want = removed_by_force(values)
    assert {i: r.removed for i, r in got.items() if r.removed} == dict(want)
    assert {i: r.n_lines for i, r in got.items()} == {i: len((t or "").split("\n")) for i, t in enumerate(values)}
    kept = {r.doc_id: r.text for r in lines.without_repeated_lines(frame(spark, values)).collect()}
    for i, t in enumerate(values):
        left = "\n".join(x for j, x in enumerate((t or "").split("\n")) if j not in want.get(i, []))
        assert (kept[i] or "") == left if i in kept else not left.strip() and want[i]
    assert lines.repeated_lines(frame(spark, [])).count() == 0


def test_line_groups_over_the_pairwise_limit(spark, monkeypatch):
    monkeypatch.setattr(lines, "PAIRWISE", 3)
    monkeypatch.setattr(lines, "EVERY", 1)
    monkeypatch.setattr(lines, "HEAVY", 2)
    values = line_texts()
    got = {r.doc_id: r.removed for r in lines.repeated_lines(frame(spark, values)).collect() if r.removed}
    assert got == dict(removed_by_force(values))


def test_lines_of_documents_that_share_an_id(spark):
    rows = [(5, "unique words stay here\nshared line of five words", "a", 1), (5, "other words stay as well\nshared line of five words", "b", 2), (None, "shared line of five words", "c", 3), (7, "a repeated row of words", "d", 4), (7, "a repeated row of words", "e", 5), (8, "", "f", 6), (8, "", "g", 7)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, removed string, key int")
    got = collections.Counter((r.doc_id, r.n_lines, tuple(r.removed)) for r in lines.repeated_lines(docs).collect())
    assert got == {(5, 2, (1,)): 2, (None, 1, ()): 1, (7, 1, ()): 1, (8, 1, ()): 1}
    kept = lines.without_repeated_lines(docs)
    assert kept.columns == docs.columns
    got = collections.Counter((r.doc_id, r.text) for r in kept.collect())
    assert got == {(5, "unique words stay here"): 1, (5, "other words stay as well"): 1, (None, "shared line of five words"): 1, (7, "a repeated row of words"): 1, (8, ""): 2}


def test_short_lines_go_too(spark, tmp_path):
    """The query and the pipeline's stage judge lines of one and two words as well."""
    import corpus_pipeline
    from typedcensus.llm.queries import QUERIES

    values = [*line_texts(), "Les.\nhttp://a/" + "x" * 300 + "\nno spaces", "Les. Les.\nspaces no\nLes. no", "http://a/" + "x" * 300, "one two three\none two", "three one two\ntwo three"]
    frame(spark, values).write.parquet(f"{tmp_path}/documents.parquet")
    want = removed_by_force(values, least=1)
    assert want[len(values) - 3] == [0] and want[len(values) - 4] == [0, 1]
    got = {r.doc_id: r.removed for r in QUERIES["op8_lines"](spark, str(tmp_path)).collect() if r.removed}
    assert got == dict(want)
    kept = {r.doc_id: r.text for r in corpus_pipeline.line_dedup(spark, frame(spark, values), str(tmp_path)).collect()}
    for i, t in enumerate(values):
        left = "\n".join(x for j, x in enumerate((t or "").split("\n")) if j not in want.get(i, []))
        assert (kept[i] or "") == left if i in kept else not left.strip() and want[i]


def test_decontamination(spark):
    rnd = random.Random(9)
    words = [f"q{i}" for i in range(40)]
    items = [" ".join(rnd.choices(words, k=rnd.randint(3, 30))) for _ in range(12)] + [None, "", "Solo", "Twice twice twice twice twice twice twice twice twice twice twice"]
    values = []
    for _ in range(60):
        own = rnd.choices(words, k=rnd.randint(5, 60))
        w = (rnd.choice(items) or "x").split(" ")
        a = rnd.randrange(len(w))
        at = rnd.randrange(len(own))
        values.append(" - ".join(own[:at] + w[a : a + rnd.randint(1, 25)] + own[at:]).upper())
    values += [None, "", "twice " * 14, "solo!"]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    pattern = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    split = lambda t: pattern.findall((t or "").translate(LOWER))
    windows = collections.defaultdict(set)
    for i, t in enumerate(items):
        w = split(t)
        n = min(10, len(w))
        for j in range(len(w) - n + 1 if n else 0):
            windows[tuple(w[j : j + n])].add(str(i))
    want = set()
    for i, t in enumerate(values):
        w, found = split(t), set()
        hit = [False] * len(w)
        for n in {len(x) for x in windows}:
            for j in range(len(w) - n + 1):
                if x := windows.get(tuple(w[j : j + n])):
                    found |= x
                    hit[j : j + n] = [True] * n
        want.add((i, len(w), sum(hit), len(found), decontaminate.items_digest(list(found)), any(hit)))
    docs = frame(spark, values)
    for block in (decontaminate.BLOCK_BYTES, 200):
        assert set(map(tuple, decontaminate.contamination_digest(docs, bench, block_bytes=block).collect())) == want
    clean = {r.doc_id for r in decontaminate.clean_documents(docs, bench, block_bytes=200).collect()}
    assert clean == {x[0] for x in want if not x[5]}
    assert not any(r.contaminated for r in decontaminate.contamination(docs, bench.limit(0)).collect())


def test_decontamination_in_blocks_keeps_rows_apart(spark):
    items = [" ".join(f"p{i}x{j}" for j in range(15)) for i in range(12)]
    rows = [(None, items[0]), (None, "clean words only"), (None, items[1] + " more"), (3, items[2]), (3, "short"), (3, items[2]), (3, "a b c " + items[3] + " " + items[4]), (4, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    whole, parts = (collections.Counter(map(tuple, decontaminate.contamination_digest(docs, bench, block_bytes=b).collect())) for b in (decontaminate.BLOCK_BYTES, 200))
    assert sum(whole.values()) == len(rows) and parts == whole


def test_near_classes(spark, docs):
    values = texts()
    rows = {i: shingles(t) for i, t in enumerate(values)}
    by_text = collections.defaultdict(list)
    for i, t in enumerate(values):
        by_text[t or ""].append(i)
    heads = [v[0] for v in by_text.values()]
    links = {a: {b for b in heads if b != a and rows[a] and rows[b] and jaccard(rows[a], rows[b]) >= 0.8} for a in heads}
    label = {a: a for a in heads}
    for _ in heads:
        for a in heads:
            label[a] = min([label[a], *(label[b] for b in links[a])])
    want = {i: (label[v[0]], len(links[v[0]]), len(v)) for v in by_text.values() for i in v}
    got = {r.doc_id: (r.class_id, r.n_links, r.n_copies) for r in near.near_classes(docs).collect()}
    assert got == want
    kept = near.one_of_each_class(docs)
    assert {r.doc_id for r in kept.collect()} == set(label.values()) and kept.columns == docs.columns
    assert near.near_classes(frame(spark, [])).count() == 0
    assert near.near_classes(spark.createDataFrame([(None, "a b"), (None, "a b"), (4, "a b")], "doc_id long, text string")).count() == 3


def test_recall_sets_the_depth():
    d = near.depth_for(0.8, 16, near.DEPTH, 0.998)
    assert 1 - (1 - 0.8**d) ** 16 >= 0.998 > 1 - (1 - 0.8 ** (d + 1)) ** 16


def test_the_depth_does_not_depend_on_the_data(spark, monkeypatch):
    """Copies that agree in long prefixes do not make the prefixes longer."""
    rnd = random.Random(21)
    used, kept = [], near.prefix_links
    monkeypatch.setattr(near, "prefix_links", lambda forest, depth: (used.append(depth), kept(forest, depth))[1])
    words = lambda n: [f"w{rnd.randrange(10**6)}" for _ in range(n)]
    rows = []
    for _ in range(60):
        a = words(200)
        rows += [" ".join(a), " ".join([*a, "more"])]
    near.near_classes(frame(spark, rows)).count()
    assert used == [near.depth_for(0.8, 16, near.DEPTH, 0.998)]


def test_near_texts_that_share_a_doc_id(spark):
    rnd = random.Random(12)
    a, b, c = (" ".join(rnd.choices([f"u{i}" for i in range(500)], k=80)) for _ in range(3))
    rows = [(1, a, "x"), (1, b, "y"), (2, a + " more", "x"), (3, b + " more", "y"), (4, c, "z"), (None, c, "z"), (None, c + " more", "z"), (None, "alone", "n"), (None, "alone", "n"), (5, b, "y"), (5, b, "y")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, ha string")
    got = collections.Counter(map(tuple, near.near_classes(docs).select("doc_id", "class_id", "n_links", "n_copies").collect()))
    hashed = next(r for r in got if r[2:] == (0, 2))
    assert got == collections.Counter([(1, 1, 1, 1), (1, 1, 1, 3), (2, 1, 1, 1), (3, 1, 1, 1), (4, 4, 1, 2), (None, 4, 1, 2), (None, 4, 1, 1), hashed, hashed, (5, 1, 1, 3), (5, 1, 1, 3)])
    kept = near.one_of_each_class(docs)
    assert kept.columns == docs.columns
    assert collections.Counter((r.doc_id, r.ha) for r in kept.collect()) == {(1, "x"): 1, (1, "y"): 1, (4, "z"): 1, (None, "n"): 1}


def test_prefix_links_connect_what_shares_a_prefix(spark):
    rnd = random.Random(3)
    paths = {i: [rnd.randrange(3) << 48 | rnd.randrange(2) for _ in range(8)] for i in range(60)}
    forest = spark.createDataFrame([(i, p) for i, p in paths.items()], "node long, paths array<long>")
    for depth in (1, 4, 8):
        label = {i: i for i in paths}
        for _ in paths:
            for i, p in paths.items():
                for j, q in paths.items():
                    for t in range(4):
                        if p[2 * t] == q[2 * t] and (depth < 8 or p[2 * t + 1] == q[2 * t + 1]) and depth >= 1:
                            label[i] = label[j] = min(label[i], label[j])
        links = near.prefix_links(forest.repartition(5), depth)
        got = {r.node: r.component for r in components.connected_components(links).collect()}
        sizes = collections.Counter(label.values())
        if depth == 4 or depth == 8:
            assert got == {i: x for i, x in label.items() if sizes[x] > 1}
        else:
            firsts = {i: [x >> 48 for x in p[::2]] for i, p in paths.items()}
            assert all(got[i] == got[j] for i in paths for j in paths if any(a == b for a, b in zip(firsts[i], firsts[j])))


def test_blocks_count_each_pair_once(spark, monkeypatch):
    monkeypatch.setattr(verify, "BLOCK_MEMBERS", 4)
    base = [f"x{i}" for i in range(100)]
    values = [" ".join(base[:i] + ["y"] + base[i + 1 :]) for i in range(30)]
    got = near.near_classes(frame(spark, values)).collect()
    want = [sum(jaccard(shingles(a), shingles(b)) >= 0.8 for b in values) - 1 for a in values]
    assert [r.n_links for r in sorted(got)] == want and {r.class_id for r in got} == {0}


def test_components(spark):
    rnd = random.Random(4)
    edges = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(170)] + [(1000 + i, 1001 + i) for i in range(60)]
    label = {x: x for e in edges for x in e}
    for _ in range(400):
        for a, b in edges:
            label[a] = label[b] = min(label[a], label[b])
    got = {r.node: r.component for r in components.connected_components(spark.createDataFrame(edges, "u long, v long")).collect()}
    linked = {x for a, b in edges if a != b for x in (a, b)}
    assert got == {x: label[x] for x in linked}


def test_decontamination_of_repeated_words_is_linear():
    index = decontaminate.BenchmarkIndex([("a", "w " * 30), ("b", "w " * 12 + "x"), ("c", "x y")], 10, 5)
    text = "w " * 100_000 + "- z x y"
    counts, found = index.scan(np.frombuffer(text.encode(), np.uint8), np.array([0, len(text)]))
    assert counts.tolist() == [100_003] and found == {0: ([(0, 100_000), (100_001, 100_003)], [0, 1, 2])}
