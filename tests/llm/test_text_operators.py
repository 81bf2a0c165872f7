"""Row-wise operators: rules, tokens, personal data, pages, placement."""

import hashlib
import random
import re

import pytest
from pyspark.sql import functions as F

from condrules.llm import bpe_lexicon, bpe_rules, html_blocks, pii, quality, sharding, token_counts
from condrules.llm.queries import tokenizer_path
from tests.llm.helpers import ODD, WORDS, documents

LIBRARY = pytest.importorskip("tokenizers")


@pytest.fixture(scope="module")
def library():
    return LIBRARY.Tokenizer.from_file(tokenizer_path())


@pytest.fixture(scope="module")
def texts():
    draw = random.Random(5)
    alphabet = [*"abc 's  \n\t1!  é<", "<|endoftext|>", " ", "  ", "\n ", " \n", "　", "\x1c", "\xa0", "日本", "the ", "of ", "՘", "⺟"]
    made = ["".join(draw.choice(alphabet) for _ in range(draw.randint(0, 60))) for _ in range(300)]
    return [*ODD, *made, "ab" * 3000, "!" * 3000, " " * 2000]


def clashing(df):
    """The same rows with columns named like the operators' own."""
    return df.withColumns({c: F.lit(1) for c in ("k", "words", "kept", "n_words", "spans", "row", "mark", "digest", "slot_x", "value")})


def test_quality_by_hand(spark):
    run = " ".join(f"w{i}" for i in range(8))
    docs = documents(spark, [*ODD, f"{run} {run} tail", "line one\nline one\n\nline two # $", " ".join(f"u{i}" for i in range(30))])
    got = {r["doc_id"]: r for r in quality.verdicts(quality.ledger(clashing(docs))).collect()}
    for k, t in enumerate([*ODD], 1):
        assert got[k]["n_words"] == len(WORDS.findall(t or ""))
        assert got[k]["word_chars"] == sum(map(len, WORDS.findall(t or "")))
    assert got[11]["n_repeat_words"] == 16 and got[11]["base_failed"]
    assert (got[12]["n_dup_lines"], got[12]["n_symbols"], got[12]["n_lines"]) == (1, 2, 3)
    assert got[13]["kept"] and not got[13]["base_failed"]
    assert got[8]["n_repeat_words"] == 6000


def test_quality_policies_are_masks(spark):
    good = " ".join(f"u{i}" for i in range(30))
    docs = clashing(documents(spark, [good, good + " #" * 9, "few words", None, (1, good)]))
    assert sorted(r["doc_id"] for r in quality.apply_policy(docs, 1).collect()) == [1, 1, 2]
    kept = quality.apply_policy(docs, 2)
    assert kept.columns == docs.columns and sorted(r["doc_id"] for r in kept.collect()) == [1, 1]
    table = {r["rule"]: (r["n_failed"], r["n_only"]) for r in quality.ablation(quality.ledger(docs)).collect()}
    assert table["too_few_words"] == (2, 2) and table["symbol_ratio"] == (1, 1)
    assert quality.apply_policy(docs.where("false")).count() == 0


def test_ids_equal_library(spark, library, texts):
    docs = documents(spark, texts)
    codec = bpe_lexicon.BpeCodec(docs, tokenizer_path(), n_words=200)
    encoded = codec.encode(clashing(docs)).cache()
    got = {r["doc_id"]: list(r["ids"]) for r in encoded.collect()}
    back = {r["doc_id"]: r["text"] for r in codec.decode(encoded).collect()}
    digests = {r["doc_id"]: r for r in codec.round_trip(docs).collect()}
    for k, t in enumerate(texts, 1):
        want = library.encode(t or "", add_special_tokens=False).ids
        assert got[k] == want
        assert back[k] == library.decode(want, skip_special_tokens=False) == (t or "")
        assert digests[k]["n_tokens"] == len(want)
        assert digests[k]["ids_sha256"] == hashlib.sha256(",".join(map(str, want)).encode()).hexdigest()
        assert digests[k]["decoded_sha256"] == hashlib.sha256((t or "").encode()).hexdigest()
    assert all(r["decodes"] for r in codec.encode_checked(docs).collect())
    assert codec.round_trip(docs.where("false")).count() == 0


def test_counts_equal_library(spark, library, texts):
    got = {r["doc_id"]: r for r in token_counts.count_tokens(clashing(documents(spark, texts)), tokenizer_path(), 50).collect()}
    for k, t in enumerate(texts, 1):
        n = len(library.encode(t or "", add_special_tokens=False).ids)
        assert (got[k]["n_bytes"], got[k]["n_tokens"], got[k]["over_limit"]) == (len((t or "").encode()), n, n > 50)


def test_lexicon_is_minimal_and_exact():
    draw = random.Random(1)
    words = {"".join(draw.choice("ab") for _ in range(draw.randint(1, 7))).encode() for _ in range(90)}
    table = {w: tuple(w) for w in words}
    lexicon = bpe_lexicon.Lexicon(bpe_lexicon.compile_lexicon(table))
    assert all(lexicon.get(w) == ids for w, ids in table.items())
    assert all(lexicon.get(w) is None for w in (b"", b"c", b"abababababab") if w not in table)
    suffixes = {frozenset(w[i:] for w in words if w[:i] == p) for x in words for i in range(len(x) + 1) for p in [x[:i]]}
    assert lexicon.n_states == len(suffixes)  # one state for each distinct set of endings
    assert bpe_lexicon.Lexicon(bpe_lexicon.compile_lexicon({})).get(b"a") is None


def test_merges_agree():
    rules = bpe_rules.BpeRules(bpe_rules.read_file(tokenizer_path()))
    draw = random.Random(2)
    for _ in range(300):
        data = "".join(draw.choice("theranoulyingst ") for _ in range(draw.randint(1, 40))).encode()
        ids = rules.merge_ids(data)
        assert ids == rules.merge_short(data) == tuple(s for s in rules._linked_merge(data)[0] if s >= 0)
        assert rules.merge_count(data) == len(ids)


PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def plain(text):
    def luhn(d):
        return sum(x if i % 2 == 0 else sum(divmod(2 * x, 10)) for i, x in enumerate(map(int, reversed(d)))) % 10 == 0

    out = {}
    for kind, pattern in PATTERNS.items():
        out[kind] = []
        for m in re.finditer(pattern, text):
            d = re.sub("[^0-9]", "", m[0])
            fits = {"email": True, "ip": kind == "ip" and all(int(x) <= 255 for x in m[0].split(".")), "card": 16 <= len(d) <= 19 and luhn(d), "phone": 8 <= len(d) <= 15}
            if fits[kind]:
                out[kind].append(m.span())
    return out


def test_plain_spans_equal_patterns():
    draw = random.Random(2)
    alphabet = [*"0123456789" * 2, *"..--  +()@@ab%", "255", "1.2.3.4", "4539578763621486"]
    for _ in range(20000):
        text = "".join(draw.choice(alphabet) for _ in range(draw.randint(0, 40)))
        assert pii.plain_spans(text) == plain(text)


@pytest.mark.parametrize(
    ("text", "kind", "part"),
    [
        ("write john.doe [at] mail.example [dot] com now", "email", "john.doe [at] mail.example [dot] com"),
        ("ask john at mail dot com please", "email", "john at mail dot com"),
        ("call plus one four one five five five five two six seven one", "phone", "plus one four one five five five five two six seven one"),
        ("call +1 double four five, five five five, two six seven one", "phone", "+1 double four five, five five five, two six seven one"),
        ("card four five three nine five seven eight seven six three six two one four eight six ok", "card", "four five three nine five seven eight seven six three six two one four eight six"),
        ("ip one nine two dot one six eight dot one dot two end", "ip", "one nine two dot one six eight dot one dot two"),
        ("jоhn@mаil.cоm x", "email", "jоhn@mаil.cоm"),
        ("n: ４５３９５７８７６３６２１４８６.", "card", "４５３９５７８７６３６２１４８６"),
        ("x +1 (４１５) 555-2671 y", "phone", "+1 (４１５) 555-2671"),
    ],
)
def test_disguises_map_back(text, kind, part):
    found = [(s["kind"], text[s["start"] : s["end"]]) for s in pii.spans_of(text)]
    assert (kind, part) in found


@pytest.mark.parametrize("text", ["meet me at noon dot", "look at example.com", "one two three go", "a dot " * 20000, "a@" * 20000, "9" * 20000, "один два", "", "­"])
def test_no_disguise(text):
    assert [s for s in pii.spans_of(text) if not s["plain"]] == []


def test_pii_on_tables(spark):
    texts = [*ODD, "mail a@b.co and c@d.ef", "call +1 415 555 2671, a [at] b [dot] com"]
    docs = documents(spark, texts)
    got = {r["doc_id"]: r for r in pii.digest(pii.find(clashing(docs))).collect()}
    assert got[11]["spans"] == "email:5:11,email:16:22" and got[11]["n_email"] == 2
    assert got[11]["base_sha256"] == hashlib.sha256(b"email:5:11,email:16:22").hexdigest()
    assert got[12]["n_email"] == 0 and got[12]["n_phone"] == 1 and "email:" in got[12]["spans"]
    assert got[1]["spans"] == "" and got[1]["base_sha256"] == hashlib.sha256(b"").hexdigest()
    clean = {r["doc_id"]: r["text"] for r in pii.redact(clashing(docs)).collect()}
    assert clean[11] == "mail [email] and [email]" and clean[1] is None and clean[12] == "call [phone], [email]"
    assert pii.find(docs.where("false")).count() == 0


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body class="has-sidebar">
<nav><ul><li><a href="/x">Menu</a></li></ul></nav><div class="cookie-notice">We use cookies</div><div class="ad">Buy</div>
<article><h1>Head &amp; tail</h1><p><b>First <i>par</i>agraph.<br><p>Second&nbsp;one
 here.</p><aside>Related</aside><form>Mail: <input></form><p>Last.</p><section id="comments"><p>Nice post</p></section></article>
<footer>&copy; me</footer>"""


def test_page(spark):
    assert html_blocks.main_text(PAGE) == "Head & tail First paragraph. Second one here. Last."


def test_unmarked_page():
    body = "<div id=content><h2>Title</h2><p>" + "word " * 40 + "</p><p>Short.</p><p>" + "tail " * 30 + "</p></div>"
    page = f'<body><div id="header"><a href=x>Home</a></div>{body}<div class="comments"><p>{"say " * 40}</p></div>'
    assert html_blocks.main_text(page) == " ".join(["Title", *["word"] * 40, "Short.", *["tail"] * 30])


@pytest.mark.parametrize("page", ["", "<", "<" * 500, "<p", "<!--", "<script>x", "</div></p>", '<a b="' * 3000, "<div>" * 5000])
def test_broken_pages(page):
    assert isinstance(html_blocks.main_text(page), str)


def test_pages_table(spark):
    pages = spark.createDataFrame([(1, "u", PAGE), (1, "u", PAGE), (2, None, None), (3, "v", "Hi")], "page_id long, url string, html string")
    got = sorted((r["page_id"], r["text"], r["n_chars"]) for r in html_blocks.extract(pages.withColumn("text", F.lit(0))).collect())
    assert [(g[0], g[2]) for g in got] == [(1, 51), (1, 51), (2, 0), (3, 2)] and got[3][1] == "Hi"
    assert html_blocks.extract(pages.where("false")).count() == 0


def test_lookup_table():
    names = [f"s{i}" for i in range(10)]
    table = sharding.fill_table(names, 1009)
    sizes = [table.count(i) for i in range(10)]
    assert sum(sizes) == 1009 and max(sizes) - min(sizes) <= 1
    fewer = sharding.fill_table(names[:-1], 1009)
    moved = sum(a != b for a, b in zip(table, fewer) if a != 9)
    assert moved < 0.15 * 1009
    for bad in (lambda: sharding.fill_table(names, 1000), lambda: sharding.fill_table([], 7), lambda: sharding.fill_table(["a", "a"], 7)):
        with pytest.raises(ValueError):
            bad()


def test_placement(spark):
    docs = documents(spark, [*ODD, (1, "again"), (None, "x")])
    placed = sharding.place(docs, "doc_id", ["a", "b", "c"], 101)
    rows = placed.collect()
    assert len(rows) == len(ODD) + 2 and len({r["shard_id"] for r in rows if r["doc_id"] == 1}) == 1
    assert "Python" not in placed._jdf.queryExecution().executedPlan().toString()
    assert sum(r["n_rows"] for r in sharding.shard_sizes(placed).collect()) == len(rows)
    with pytest.raises(ValueError):
        sharding.place(docs.withColumn("slot", F.lit(1)), "doc_id", ["a"], 101)


def test_batch_encoding_equals_one_by_one():
    import numpy as np

    rules = bpe_rules.BpeRules(bpe_rules.read_file(tokenizer_path()))
    draw = random.Random(6)
    words = list({"".join(draw.choice("theranoulyingst é🙂") for _ in range(draw.randint(1, 60))).encode() for _ in range(1500)})
    known = {w: rules.merge_ids(w) for w in words[::3]}
    lexicon = bpe_lexicon.Lexicon(bpe_lexicon.compile_lexicon(known))
    for lex in (lexicon, bpe_lexicon.Lexicon(bpe_lexicon.compile_lexicon({}))):
        batch = bpe_lexicon.BatchEncoder(rules, lex)
        ends = np.concatenate([[0], np.cumsum([len(w) for w in words])])
        counts, flat = batch.encode(np.frombuffer(b"".join(words), np.uint8), ends)
        got = np.split(flat, np.cumsum(counts)[:-1])
        assert [tuple(g.tolist()) for g in got] == [rules.merge_ids(w) for w in words]
