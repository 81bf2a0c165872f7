"""Operators that compare documents, archives, and the pipeline."""

import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from condrules.llm import decontam, line_dedup, ngram_join, queries, warc
from condrules.llm.components import connected_components
from tests.llm.helpers import ODD, components, deleted_lines, documents
from tests.llm.test_text_operators import clashing


def vocabulary(n, draw):
    return ["".join(draw.choice("abcdefghij") for _ in range(6)) for _ in range(n)]


@pytest.fixture(scope="module")
def near():
    """Copies, near copies around the bound, shared passages, and odd texts."""
    draw = random.Random(3)
    words = vocabulary(4000, draw)
    passage = draw.choices(words, k=60)
    texts = []
    for g in range(6):
        base = draw.choices(words, k=draw.choice([12, 60, 150]))
        for _ in range(draw.choice([3, 12, 40])):
            copy = list(base)
            for _ in range(draw.randint(0, 6)):
                copy[draw.randrange(len(copy))] = draw.choice(words)
            texts.append(" ".join(copy))
        texts += [texts[-1]] * 4 + [texts[-1].upper()]
    for _ in range(20):
        texts.append(" ".join(draw.choices(words, k=80) + passage + draw.choices(words, k=40)))
        texts.append(" ".join(passage + draw.choices(words, k=draw.randint(0, 20))))
    return [*ODD, *texts, "a b c d e", "one", "ONE"]


def test_components_equal_brute_force(spark, near, monkeypatch):
    docs = documents(spark, near)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.components_of(clashing(docs)).collect()}
    want = components(dict(enumerate(near, 1)))
    assert got == want
    kept = {r["doc_id"] for r in ngram_join.one_of_each(docs.union(docs.where("doc_id = 1"))).collect()}
    assert kept == {k for k, (_, c) in want.items() if k == c}


def test_null_ids_and_empty_tables(spark):
    docs = documents(spark, [(None, "a b c d e f"), (7, "a b c d e f"), (9, "a b c d e f")])
    got = sorted((str(r["doc_id"]), r["component_id"]) for r in ngram_join.components_of(docs).collect())
    assert got == [("7", 7), ("9", 7), ("None", None)]
    assert sorted(str(r["doc_id"]) for r in ngram_join.one_of_each(docs).collect()) == ["7", "None"]
    assert ngram_join.components_of(docs.where("false")).count() == 0


def test_adaptive_links_in_blocks():
    draw = random.Random(9)
    base = sorted(draw.sample(range(10**6), 100))
    sets = []
    for _ in range(120):
        own = [x for x in base if draw.random() > 0.12] + draw.sample(range(10**6, 2 * 10**6), draw.randint(0, 3))
        sets.append(own)
    import numpy as np

    tokens = [np.array(sorted(s), np.uint64) for s in sets]
    sizes = [len(s) for s in sets]

    def forest(links):
        root = list(range(len(sets)))

        def find(x):
            while root[x] != x:
                x = root[x]
            return x

        for a, b in links:
            assert 100 * len(set(sets[a]) & set(sets[b])) >= 80 * len(set(sets[a]) | set(sets[b]))
            root[max(find(a), find(b))] = min(find(a), find(b))
        return [find(i) for i in range(len(sets))]

    every = [(a, b) for a in range(len(sets)) for b in range(a) if 100 * len(set(sets[a]) & set(sets[b])) >= 80 * len(set(sets[a]) | set(sets[b]))]
    whole = ngram_join.adaptive_links(sizes, tokens)
    assert forest(whole) == forest(every) and len(whole) < len(sets)
    side = [i % 2 for i in range(len(sets))]
    cross = ngram_join.adaptive_links(sizes, tokens, side)
    assert all(side[a] != side[b] for a, b in cross)
    half = [[i for i in range(len(sets)) if side[i] == s] for s in (0, 1)]
    inner = [(h[a], h[b]) for h in half for a, b in ngram_join.adaptive_links([sizes[i] for i in h], [tokens[i] for i in h])]
    assert forest(cross + inner) == forest(every)


def sets_of(texts):
    """Shingle sets in a global order, rare first, as the join gets them."""
    sets = ngram_join.shingle_sets(pa.array(texts, pa.string()))
    token, df = np.unique(np.concatenate(sets), return_counts=True)
    often = dict(zip(token.tolist(), df.tolist()))
    shared = [[x for x in s.tolist() if often[x] > 1] for s in sets]
    return [len(s) for s in sets], [np.array(sorted(s, key=lambda x: (often[x], x)), np.uint64) for s in shared]


def same_components(texts):
    sizes, sets = sets_of(texts)
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in ngram_join.adaptive_links(sizes, sets):
        root[max(find(a), find(b))] = min(find(a), find(b))
    got = {i: (sizes[i], find(i)) for i in range(len(texts))}
    return got == components(dict(enumerate(texts)))


@pytest.mark.parametrize("size", range(9, 23))
def test_links_of_windows(size):
    words = vocabulary(60, random.Random(size))
    assert same_components([" ".join(words[i : i + size]) for i in range(61 - size)])


def test_links_of_short_sets_among_long():
    draw = random.Random(12)
    words = vocabulary(3000, draw)
    short = words[:10]
    group = []
    for _ in range(100):
        copy = short + words[10:110]
        copy[draw.randrange(20, 110)] = draw.choice(words)
        group.append(" ".join(copy))
    pairs = []
    for n in range(9, 23):
        own = draw.choices(words, k=n)
        pairs += [" ".join(own), " ".join(own[:-1]), " ".join(own[1:])]
    assert same_components([" ".join(short), " ".join(short[:-1]), *group, *pairs])


def test_components_of_edges(spark):
    edges = [(i, i + 1) for i in range(1, 30)] + [(50, 40), (41, 50), (60, 60)]
    got = {r["node"]: r["component"] for r in connected_components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {**{i: 1 for i in range(1, 31)}, 40: 40, 41: 40, 50: 40}
    assert connected_components(spark.createDataFrame([], "u long, v long")).count() == 0


def line(draw, n):
    return " ".join(draw.choice(["al", "be", "ga", "de", "ep", "ze"]) + str(draw.randrange(900)) for _ in range(n))


@pytest.fixture(scope="module")
def lined():
    draw = random.Random(4)
    pool = [line(draw, n) for n in (3, 5, 10, 20, 30, 60, 80, 25, 26, 49, 50, 51)]
    texts = []
    for _ in range(60):
        own = [draw.choice(pool) if draw.random() < 0.7 else line(draw, draw.randint(1, 40)) for _ in range(draw.randint(1, 9))]
        if draw.random() < 0.3:
            own.insert(draw.randrange(len(own)), "")
        texts.append("\n".join(own))
    return texts + [texts[0], texts[3], "  " + pool[5] + " ", ""]


def test_line_dedup_equals_brute_force(spark, lined):
    docs = documents(spark, lined)
    want = deleted_lines(list(enumerate(lined, 1)))
    assert sum(map(bool, want.values())) > 10
    for r in line_dedup.removals(clashing(docs)).collect():
        rows = lined[r["doc_id"] - 1].split("\n")
        assert r["n_removed"] == len(want[r["doc_id"]])
        assert r["text"] == "\n".join(x for i, x in enumerate(rows) if i not in want[r["doc_id"]])
    left = line_dedup.dedup(clashing(docs))
    assert left.columns == clashing(docs).columns
    for r in left.collect():
        assert r["n_chars"] == len(r["text"])


def test_line_dedup_odd_rows(spark):
    long = line(random.Random(1), 60)
    docs = documents(spark, [*ODD, (20, long), (20, long), (21, long), (None, long), (22, f"keep\n{long}")])
    got = sorted((str(r["doc_id"]), r["n_removed"]) for r in line_dedup.removals(docs).collect())
    assert [g for g in got if g[0] in ("20", "21", "22", "None")] == [("20", 1), ("20", 1), ("21", 1), ("22", 1), ("None", 0)]
    assert {r["doc_id"] for r in line_dedup.dedup(docs).collect()} == {*range(1, 11), None, 22}
    assert line_dedup.removals(docs.where("false")).count() == 0


def test_decontamination(spark):
    draw = random.Random(8)
    words = vocabulary(3000, draw)
    items = [draw.choices(words, k=n) for n in (40, 20, 14, 9, 6, 3)]
    benchmark = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(items)] + [(8, None), (9, "")], "item_id long, text string")
    filler = lambda n: draw.choices(words, k=n)
    swapped = list(items[0])
    for at in (6, 17, 28):
        swapped[at] = "other"
    texts = [
        " ".join(filler(30) + items[0] + filler(30)),  # whole
        " ".join(filler(9) + swapped + filler(4)),  # substituted
        " ".join(w.upper() + "," for w in items[1]),  # other case, punctuation
        "\n".join(items[2]),
        " ".join(filler(5) + items[3] + filler(5)),  # short items, as a whole
        " ".join(items[4]),
        " ".join(filler(20) + items[5] + filler(20)),  # three words are no evidence
        " ".join(filler(20) + items[0][:10] + filler(20)),  # ten tokens of forty
        " ".join(filler(200)),
        " ".join(items[0] + filler(3) + items[1] + filler(3) + items[0]),
    ]
    docs = documents(spark, texts + ODD)
    rows = decontam.overlaps(clashing(docs), benchmark).collect()
    got = {(r["doc_id"], r["item_id"]): (r["n_match"], r["n_substituted"]) for r in rows}
    assert got == {(1, 0): (40, 0), (2, 0): (37, 3), (3, 1): (20, 0), (4, 2): (14, 0), (5, 3): (9, 0), (6, 4): (6, 0), (10, 0): (40, 0), (10, 1): (20, 0)}
    assert len(rows) == len(got)
    left = decontam.clean(clashing(docs), benchmark)
    assert left.columns == clashing(docs).columns
    assert {r["doc_id"] for r in left.collect()} == {7, 8, 9, *range(11, 21)}
    nothing = benchmark.where("false")
    assert decontam.clean(docs, nothing).count() == docs.count() and decontam.overlaps(docs, nothing).count() == 0
    assert decontam.overlaps(docs.where("false"), benchmark).count() == 0


@pytest.mark.parametrize("n, substituted", [(5, 1), (8, 1), (9, 1), (11, 2), (12, 2), (13, 1), (13, 2), (14, 2), (16, 2), (16, 3), (20, 3)])
def test_substituted_passages(n, substituted):
    draw = random.Random(n)
    words = vocabulary(3000, draw)
    item = draw.choices(words, k=n)
    index = decontam.SeedIndex([(7, " ".join(item))])
    texts, want, filler = [], [], []
    for i in range(200):
        own = list(item)
        for at in draw.sample(range(n), substituted):
            own[at] = "other"
        around = [draw.choices(words, k=draw.choice([0, 1, 20])) for _ in range(2)]
        texts.append(" ".join(around[0] + own + around[1]))
        want.append((i, 7, n - substituted))
        filler.append(" ".join(draw.choices(words, k=60)))
    assert [o[:3] for o in index.overlaps(pa.array(texts))] == want
    assert index.overlaps(pa.array(filler)) == []
    # tokens missing at the ends of a text count like substituted ones
    cut = [" ".join(item[substituted:]), " ".join(item[: n - substituted])]
    assert [o[:3] for o in index.overlaps(pa.array(cut))] == [(0, 7, n - substituted), (1, 7, n - substituted)]


def test_every_fifth_token_substituted():
    words = vocabulary(40, random.Random(1))
    swapped = ["other" if i % 5 == 4 else w for i, w in enumerate(words)]
    got = decontam.SeedIndex([(1, " ".join(words))]).overlaps(pa.array([" ".join(swapped)]))
    assert [o[:4] for o in got] == [(0, 1, 32, 7)]


def test_decontamination_in_blocks(spark, monkeypatch):
    draw = random.Random(2)
    words = vocabulary(500, draw)
    items = [" ".join(draw.choices(words, k=20)) for _ in range(12)]
    benchmark = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    docs = documents(spark, [f"x {t} y" for t in items])
    whole = {tuple(r) for r in decontam.overlaps(docs, benchmark).collect()}
    monkeypatch.setattr(decontam, "BLOCK_CHARS", 600)
    assert {tuple(r) for r in decontam.overlaps(docs, benchmark).collect()} == whole and len(whole) == 12
    assert decontam.clean(docs, benchmark).count() == 0


def test_archives(spark):
    page = "<p>" + "long " * 300
    rows = [(i, f"http://www.site{i % 5}.example.com:80/a/{i}?q=1#f", f"page {i}") for i in range(1, 1300)]
    rows += [(2000, "https://x.org/", page), (2001, "https://x.org/", page), (2002, None, page), (2003, "bad url[", None), (None, "n", page), (2004, "u", "é" * 600), (2004, "u", "é" * 600)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit("x"))
    captures = warc.Captures.write(pages)
    got = captures.read_all(payloads=True).collect()
    assert len(got) == len(rows)
    kinds = {r["page_id"]: (r["record_type"], r["refers_to"]) for r in got}
    assert kinds[2000] == kinds[2001] == ("revisit", 2002) and kinds[2002] == ("response", None)
    assert kinds[None] == ("revisit", 2002) and kinds[2004] == ("response", None)
    text = {k: h for k, _, h in rows}
    for r in got:
        assert r["payload_bytes"] == len((text[r["page_id"]] or "").encode())
        if r["record_type"] == "response":
            assert r["payload"].decode() == (text[r["page_id"]] or "")
    wanted = spark.createDataFrame([("http://www.site3.example.com/a/8?q=1",), ("https://x.org",), ("http://none.org/",)], "url string")
    found = sorted((r["page_id"], r["url"]) for r in captures.lookup(wanted).collect())
    assert [f[0] for f in found] == [8, 2000, 2001]
    assert captures.directory.count() > 1
    assert warc.Captures.write(pages.where("false")).read_all().count() == 0


def test_url_keys():
    assert warc.url_key("http://www.Example.com:80/a?b=1#c") == "com,example,www)/a?b=1"
    assert warc.url_key("https://example.com:8443") == "com,example:8443)/"
    assert warc.url_key(None) == ")"


def test_pipeline(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names = docs.columns
    before = docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf).cache()
        assert docs.columns == names, name
        assert 0 < docs.count() <= before
        before = docs.count()
    last = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert last.count() == before and last.where("not decodes").count() == 0
    assert {r["doc_id"] for r in corpus_pipeline.run(spark, sf).select("doc_id").collect()} == {r["doc_id"] for r in last.select("doc_id").collect()}


def test_every_operator_has_a_query():
    found = queries.queries()
    assert {int(k[2:].split("_")[0]) for k in found} == set(range(1, 11))
    assert set(queries.oracle_sql()) <= set(found)
