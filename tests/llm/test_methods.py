"""The dealt methods against plain versions, and on hot, long and generated inputs."""

import random
import time
from itertools import groupby

import pyarrow as pa
import pytest

from condrules.llm import bpe_batch, bpe_lexicon, common, decontam, html_blocks, line_dedup, ngram_join, pii, sharding
from condrules.llm.bpe_rules import BpeRules, read_file
from condrules.llm.queries import tokenizer_path
from tests.llm.helpers import components, deleted_lines, documents
from tests.llm.test_corpus_operators import line, vocabulary

# ---- line winnowing ---------------------------------------------------------


def test_selected_lines_are_window_minima():
    draw = random.Random(5)
    for _ in range(300):
        sizes = [draw.randint(1, 30) for _ in range(draw.randint(0, 25))]
        hashes = [bytes([draw.randrange(6)]) * 16 for _ in sizes]
        ends = line_dedup._forward(sizes, 50)
        for start, end in enumerate(ends):
            assert sum(sizes[start : end + 1]) >= 50 > sum(sizes[start:end])
        assert line_dedup.selected(hashes, ends) == [min(range(a, b + 1), key=lambda i: (hashes[i], i)) for a, b in enumerate(ends)]
        want = [(max(a for a in range(b + 1) if sum(sizes[a : b + 1]) >= 50), b) for b in range(len(sizes)) if sum(sizes[: b + 1]) >= 50]
        assert line_dedup._backward(sizes, 50) == want


def test_only_repeated_fingerprints_are_extended(spark):
    draw = random.Random(6)
    shared = "\n".join(line(draw, 20) for _ in range(6))
    texts = ["\n".join(line(draw, 20) for _ in range(30)) for _ in range(40)]
    texts[3] = f"{texts[3]}\n{shared}\n{line(draw, 9)}"
    texts[30] = f"{line(draw, 7)}\n{shared}\n{texts[30]}"
    docs = documents(spark, texts)
    lines = line_dedup.fingerprints(docs)
    chosen = lines.selectExpr("inline(fps)")
    assert 0 < chosen.count() < sum(len(t.split("\n")) for t in texts)
    hot = chosen.groupBy("fp").count().where("count > 1").count()
    assert 0 < hot <= 6
    spans = {r["k"]: sorted((x["first"], x["last"]) for x in r["spans"]) for r in line_dedup.repeated_spans(docs).collect()}
    assert list(spans) == [31] and min(spans[31])[0] == 1 and max(b for _, b in spans[31]) == 6


def test_hot_passages_and_a_long_text(spark, monkeypatch):
    monkeypatch.setattr(line_dedup, "MOST_HOT", 10)
    draw = random.Random(7)
    passage = "\n".join(line(draw, 15) for _ in range(5))
    texts = [f"{line(draw, 12)}\n{passage}\n{line(draw, 12)}" if i % 3 else line(draw, 70) for i in range(90)]
    texts.append("\n".join([line(draw, 11) for _ in range(20_000)] + passage.split("\n")))
    want = deleted_lines(list(enumerate(texts[:-1], 1)))
    got = {r["doc_id"]: r["n_removed"] for r in line_dedup.removals(documents(spark, texts)).collect()}
    assert got.pop(91) == 5
    assert got == {k: len(v) for k, v in want.items()}


# ---- line blocks ------------------------------------------------------------


def test_sums_decide_on_unmarked_pages(monkeypatch):
    body = "".join(f"<p>{'word ' * 30}</p><p>Short.</p>" for _ in range(4)) + "<p><a href=/y>Linked</a></p><p>End.</p>"
    links = "".join(f"<li><a href=/{i}>Elsewhere {i}</a></li>" for i in range(5))
    page = f"<body><div><p>Sign of a shop</p></div><ul>{links}</ul><div>{body}</div><ul>{links}</ul><div><p>Made by us</p></div>"
    want = " ".join((["word"] * 30 + ["Short."]) * 4 + ["Linked", "End."])
    assert html_blocks.main_text(page) == want
    # without the sums each line is its own stretch, and short ones are lost or strangers kept
    monkeypatch.setattr(html_blocks, "window_sums", lambda w, depth=3: list(w))
    assert html_blocks.main_text(page) != want


def test_a_mark_beside_a_denser_text_is_not_believed():
    text = "<p>" + "long text " * 30 + "</p>"
    page = f"<article><p>Teaser</p></article><div>{text * 3}</div>"
    assert html_blocks.main_text(page).startswith("Teaser long text") and len(html_blocks.main_text(page)) > 800


def plain_kept(weights, depth, least):
    """Runs of positive sums, from their first line with a weight, if one of their sums is great enough."""
    sums = [sum(weights[i : i + depth]) for i in range(len(weights))]
    runs = [list(g) for positive, g in groupby(range(len(weights)), key=lambda i: sums[i] > 0) if positive]
    kept = [False] * len(weights)
    for run in runs:
        run = run[next(j for j, i in enumerate(run) if weights[i]) :]
        for i in run:
            kept[i] = max(sums[j] for j in run) >= least
    return kept


def test_stretches_equal_plain_version():
    draw = random.Random(8)
    for _ in range(2000):
        weights = [draw.choice([0, 0, 0, 1, 5, 20, 90]) for _ in range(draw.randint(0, 14))]
        for least in (1, 30, 80):
            assert html_blocks.kept_lines(weights, least) == plain_kept(weights, 3, least)


def test_stray_closers_take_linear_time():
    start = time.perf_counter()
    html_blocks.main_text("<div>" * 60_000 + "</p>" * 60_000)
    assert time.perf_counter() - start < 10


# ---- spaced seeds -----------------------------------------------------------


def plain_overlaps(items, texts):
    """All diagonals of all pairs, by the rule that accepts a stretch."""
    out = {}
    for i, item in enumerate(items):
        for t, text in enumerate(texts):
            best = None
            for shift in range(-len(item) + 1, len(text)):
                a, b = max(0, shift), min(len(text), shift + len(item))
                same = [text[k] == item[k - shift] for k in range(a, b)]
                if 100 * sum(same) >= 80 * len(item) and (best is None or sum(same) > best):
                    best = sum(same)
            if best is not None and len(item) >= 5:
                out[t, i] = best
    return out


def test_overlaps_by_share_equal_plain_version():
    draw = random.Random(9)
    found = 0
    for _ in range(40):
        words = vocabulary(draw.choice([3, 8, 300]), draw)
        items = [draw.choices(words, k=draw.randint(3, 16)) for _ in range(5)]
        texts = [draw.choices(words, k=draw.randint(0, 30)) for _ in range(5)]
        own = list(draw.choice(items))
        own[draw.randrange(len(own))] = "other"
        texts.append(draw.choices(words, k=4) + own)
        got = {(t, i): n for t, i, n, *_ in decontam.SeedIndex([(i, " ".join(x)) for i, x in enumerate(items)]).overlaps(pa.array([" ".join(x) for x in texts]))}
        for key, n in plain_overlaps(items, texts).items():
            found += 1
            assert got[key] == n
    assert found > 40


def test_hot_seeds_are_merged():
    index = decontam.SeedIndex([(1, " ".join(["w"] * 600)), (2, " ".join(["a", "b"] * 60))])
    start = time.perf_counter()
    got = index.overlaps(pa.array([" ".join(["w"] * 20_000), " ".join(["a", "b"] * 500)]))
    assert [g[:3] for g in got] == [(0, 1, 600), (1, 2, 120)]
    assert time.perf_counter() - start < 10


# ---- personal data ----------------------------------------------------------

SPELLED = {"en": "zero one two three four five six seven eight nine", "de": "null eins zwei drei vier fünf sechs sieben acht neun",
           "fr": "zéro un deux trois quatre cinq sept sept huit neuf", "es": "cero uno dos tres cuatro cinco seis siete ocho nueve"}
DOTS = {"en": "dot", "de": "punkt", "fr": "point", "es": "punto"}
ATS = {"en": "at", "de": "ät", "fr": "arobase", "es": "arroba"}
WIDE = {ord("0") + i: 0xFF10 + i for i in range(10)}
ARABIC = {ord("0") + i: 0x0660 + i for i in range(10)}
ALIKE = str.maketrans("aeocpx", "аеосрх")


def disguised(draw):
    """A disguised identifier, its kind, and filler around it that cannot touch it."""
    lang = draw.choice(list(DOTS))
    dot, at = DOTS[lang], ATS[lang]
    name, host, top = ("".join(draw.choices("abcdefghkmnoprstuvxz", k=n)) for n in (draw.randint(3, 80), draw.randint(3, 12), 3))
    digits = [d for d in SPELLED[lang].split()]
    kind = draw.choice(["email"] * 5 + ["ip"] * 2 + ["phone"] * 3)
    if kind == "email":
        form = draw.randrange(5)
        text = [
            f"{name} {at} {host} {dot} {top}", f"{name} [{at}] {host} [{dot}] {top}", f"{name}( {at} ){host}( {dot} ){top}",
            f"{name}@{host}.{top}".translate(ALIKE) + "", f"{name}@{host} {dot} {top}",
        ][form]
        if form == 3 and text.isascii():
            text = f"{name}@{host}​.{top}"
    elif kind == "ip":
        parts = [str(draw.randint(1, 255)) for _ in range(4)]
        spoken = f" {dot} ".join(" ".join(digits[int(c)] for c in p) for p in parts)
        text = draw.choice([".".join(parts).translate(draw.choice([WIDE, ARABIC])), f"({dot})".join(parts), spoken if lang != "fr" else f"[{dot}]".join(parts)])
    else:
        number = "".join(draw.choices("0123456789", k=draw.randint(9, 14)))
        spoken = "plus " + " ".join(digits[int(c)] for c in number)
        text = draw.choice([spoken, "+" + number.translate(draw.choice([WIDE, ARABIC])), "+" + " ".join([number[:3], number[3:]])])
    return kind, text


def test_generated_disguises_are_found_and_mapped_back():
    draw = random.Random(10)
    hits = total = 0
    for _ in range(3000):
        kind, text = disguised(draw)
        before, after = draw.choice(["", "日本語 ", "see: ", "é, "]), draw.choice(["", " ; ok", ", 日本", "!"])
        whole = before + text + after
        spans = [(s["kind"], whole[s["start"] : s["end"]]) for s in pii.spans_of(whole) if not s["plain"]]
        total += 1
        hits += (kind, text) in spans
    assert hits >= 0.98 * total, (hits, total)


def test_script_of_the_rest_changes_nothing():
    for text in ("ip 10.0.0.² x", "tel +49 30 123456 x"):
        assert [s for s in pii.spans_of(text)] == [s for s in pii.spans_of(text + " 語")] != []


def test_long_texts_take_linear_time():
    start = time.perf_counter()
    for text in ("a dot " * 60_000, "one " * 100_000, " " * 300_000 + "[", "at " * 100_000, "(at" * 60_000, "x at y " * 60_000):
        pii.spans_of(text)
    assert time.perf_counter() - start < 20


# ---- lexicon and tokens -----------------------------------------------------


def test_lexicon_is_walked_where_it_is_mapped():
    rules = BpeRules(read_file(tokenizer_path()))
    words = {w.encode(): rules.merge_ids(w.encode()) for w in (" the", " then", " thing", "ing", " é")}
    lexicon = bpe_lexicon.Lexicon(bpe_lexicon.compile_lexicon(words))
    encoder = bpe_batch.BatchEncoder(rules, lexicon)
    for array in (encoder.arcs, encoder.targets, encoder.skips, encoder.starts, encoder.ids, encoder.finals):
        assert not array.flags.owndata and not array.flags.writeable
    codec = bpe_lexicon.Codec(rules, lexicon)
    texts = pa.array(["the thing then", "", "  odd  spaces\n", "é the, x! <|endoftext|> y", "the " * 5000])
    counts, ids, same = codec.checked(texts)
    assert ids.to_pylist() == [codec.encode(t) for t in texts.to_pylist()]
    assert counts.to_pylist() == [len(x) for x in ids.to_pylist()]
    assert same.to_pylist() == [codec.decode(x) == t for x, t in zip(ids.to_pylist(), texts.to_pylist())]


# ---- similarity join over chunks and blocks ----------------------------------


@pytest.mark.parametrize("small", [{"CHUNK_TOKENS": 300}, {"CHUNK_DOCS": 7, "COMMON": 2}, {"BLOCK_DOCS": 5, "COMMON": 3}, {"FANOUT": 4, "MIN_RANGES": 30, "MERGE_BYTES": 500, "CHUNK_TOKENS": 300, "COMMON": 3}])
def test_join_over_chunks_and_blocks(spark, monkeypatch, small):
    draw = random.Random(11)
    words = vocabulary(600, draw)
    base = draw.choices(words, k=70)
    texts = []
    for _ in range(70):  # a large group of near copies
        own = list(base)
        for _ in range(draw.randint(0, 2)):
            own[draw.randrange(70)] = draw.choice(words)
        texts.append(" ".join(own))
    texts += [" ".join(base[:30] + draw.choices(words, k=40)) for _ in range(20)] + [" ".join(draw.choices(words, k=60)) for _ in range(20)]
    texts += [" ".join(draw.choices(words, k=6)) for _ in range(8)] * 2
    for name, value in small.items():
        monkeypatch.setattr(ngram_join, name, value)
    # a shuffled input is written first
    docs = documents(spark, texts).repartition(2, "text")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.components_of(docs).collect()}
    assert got == components(dict(enumerate(texts, 1)))


def test_only_inputs_that_may_change_are_written(spark, sf):
    read = spark.read.parquet(f"{sf}/documents.parquet").where("doc_id % 2 = 0").select("doc_id", common.F.upper("text").alias("text"))
    assert common.repeatable(read, "t") is read
    held = read.where("doc_id > 0").cache()
    for other in (read.repartition(3, "doc_id"), read.limit(5), read.distinct(), held.select("doc_id"), spark.range(3).toDF("doc_id"), read.join(read.select("doc_id"), "doc_id")):
        written = common.repeatable(other, "t")
        assert written is not other
        assert written.count() == other.count()
    held.unpersist()


# ---- shards -----------------------------------------------------------------


def test_chunks_of_many_tasks_are_dealt_over_all_ranges():
    homes = []
    for task in range(200):
        chunk = ngram_join._Chunk()
        chunk.add(task, ngram_join.shingle_sets(pa.array(["one two three four five six"]))[0])
        rows = chunk.rows(task << 32, 256, ngram_join.COMMON).to_pylist()
        homes += [r["bucket"] for r in rows if r["kind"] == ngram_join._CHUNK]
    assert len(homes) == 200
    assert max(homes.count(b) for b in homes) == 1


def test_shards_are_written_and_read_back(spark, tmp_path):
    docs = documents(spark, [f"text {i}" for i in range(50)] + [None, (None, "x")])
    path = f"file://{tmp_path}/shards"
    placed = sharding.place(docs, "doc_id", ["a", "b", "c"])
    sharding.write_shards(placed, path, files_per_shard=2)
    back = spark.read.parquet(path)
    assert sorted(map(str, back.select(*placed.columns).collect())) == sorted(map(str, placed.collect()))
