"""BPE encoding through a minimal acyclic transducer, and decoding.

The corpus' frequent words are counted over all documents, cut into pre-tokens
and compiled with their ids into an automaton in which equal suffixes share
states.  Each arc carries the number of words that sort before its branch, so
the sum along a path is the word's rank, and the rank addresses its ids: an
additive transducer.  The compiled lexicon is one flat file.  It is written to
the shared folder, every executor fetches it through Spark, and its workers map
it into memory, so the pages are shared on a node.  Pre-tokens outside the
lexicon are merged exactly, hence the lexicon's size affects time only.

Encoding is map-only.  The word count emits what one task has seen, at most
``COUNTED`` words at a time, before its shuffle.  ``LEXICON_WORDS`` bounds the
lexicon, whatever the corpus' size.

Defined results: a null text is encoded like an empty one, to no ids; special
strings in a text become their ids; decoding concatenates the bytes of ids and
replaces invalid UTF-8; an id outside the vocabulary raises ``KeyError``;
repeated rows and other columns play no part; an empty table gives an empty
result.
"""

from __future__ import annotations

import hashlib
import mmap
import struct
from collections import Counter
from collections.abc import Iterator
from functools import cached_property
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import SparkFiles
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condrules.llm.bpe_batch import BatchEncoder
from condrules.llm.bpe_rules import BpeRules, read_file
from condrules.llm.common import doc_text, materialise, shared_path, sliced, trimmed

LEXICON_WORDS = 60_000
#: Words one task holds before it hands its counts on.
COUNTED = 400_000
#: Words remembered by one worker before it starts anew (pre-tokens: half of it).
MEMO = 120_000
#: Bytes of text whose ids are held at once.
SLICE = 4 << 20
#: Only pre-tokens up to this many bytes enter the lexicon or the memo.
LONGEST = 64

_HEAD = struct.Struct("<4sIIII")
_MAGIC = b"MATL"


def compile_lexicon(words: dict[bytes, tuple[int, ...]]) -> bytes:
    """The automaton of ``words`` and their ids as one block of bytes.

    Words are added in sorted order.  When the next word leaves a branch, the
    branch is complete: each of its states, from the end, is replaced by an
    equal one seen before, if any.  States are numbered children first, so a
    state is known by its finality and its labelled targets.  Arcs are kept as
    sorted numbers, state and label in one, so that many words take a step at once.
    """
    known: dict[tuple, int] = {}
    states: list[tuple[bool, list[tuple[int, int]]]] = []
    sizes: list[int] = []  # words below each state

    def settle(final: bool, arcs: list[tuple[int, int]]) -> int:
        key = (final, *arcs)
        number = known.get(key)
        if number is None:
            number = known[key] = len(states)
            states.append((final, arcs))
            sizes.append(int(final) + sum(sizes[t] for _, t in arcs))
        return number

    open_arcs: list[list[tuple[int, int]]] = [[]]
    open_final = [False]
    previous = b""
    ordered = sorted(words)
    for word in [*ordered, None]:
        shared = 0
        if word is not None:
            limit = min(len(word), len(previous))
            while shared < limit and word[shared] == previous[shared]:
                shared += 1
        for depth in range(len(previous), shared, -1):
            number = settle(open_final.pop(), open_arcs.pop())
            open_arcs[-1].append((previous[depth - 1], number))
        if word is None:
            break
        for _ in range(shared, len(word)):
            open_arcs.append([])
            open_final.append(False)
        open_final[len(word)] = True
        previous = word
    root = settle(open_final[0], open_arcs[0])

    first, labels, targets, skips, finals = [], bytearray(), [], [], bytearray()
    for final, arcs in states:
        first.append(len(labels))
        finals.append(final)
        before = int(final)
        for label, target in arcs:
            labels.append(label)
            targets.append(target)
            skips.append(before)
            before += sizes[target]
    first.append(len(labels))
    ids = [words[w] for w in ordered]
    starts = [0]
    for x in ids:
        starts.append(starts[-1] + len(x))
    flat = list(chain.from_iterable(ids))
    head = _HEAD.pack(_MAGIC, root, len(states), len(labels), len(ordered))
    if len(states) >= 1 << 24:
        raise ValueError("too many states for arcs of 32 bits; lower the number of words")
    arcs = [(state << 8) | label for state in range(len(states)) for label in labels[first[state] : first[state + 1]]]
    pad = lambda b: bytes(b) + b"\0" * (-len(b) % 4)
    return b"".join(
        [head, *(struct.pack(f"<{len(x)}I", *x) for x in (first, arcs, targets, skips, starts, flat)), pad(finals), bytes(labels)]
    )


class Lexicon:
    """Looks words up in a compiled lexicon without unpacking it."""

    def __init__(self, block):
        magic, self.root, n_states, n_arcs, n_words = _HEAD.unpack_from(block, 0)
        if magic != _MAGIC:
            raise ValueError("not a compiled lexicon")
        numbers = memoryview(block)[_HEAD.size :]
        at = 0

        def take(n: int):
            nonlocal at
            view = numbers[at : at + 4 * n].cast("I")
            at += 4 * n
            return view

        self.first, self.arcs, self.targets, self.skips = take(n_states + 1), take(n_arcs), take(n_arcs), take(n_arcs)
        self.starts = take(n_words + 1)
        self.ids = take(self.starts[n_words])
        self.finals = numbers[at : at + n_states]
        self.labels_at = _HEAD.size + at + n_states + (-n_states % 4)
        self.block, self.n_words, self.n_states = block, n_words, n_states

    def get(self, word: bytes) -> tuple[int, ...] | None:
        """The ids of ``word``, or None where it is not in the lexicon."""
        state, rank, base, find, first = self.root, 0, self.labels_at, self.block.find, self.first
        for i in range(len(word)):
            arc = find(word[i : i + 1], base + first[state], base + first[state + 1]) - base
            if arc < 0:
                return None
            rank += self.skips[arc]
            state = self.targets[arc]
        if not self.finals[state]:
            return None
        return tuple(self.ids[self.starts[rank] : self.starts[rank + 1]])


def map_file(path: str) -> Lexicon:
    with open(path, "rb") as f:
        return Lexicon(mmap.mmap(f.fileno(), 0, prot=mmap.PROT_READ))


class _Memo(dict):
    """A word -> its ids, or None where its neighbours matter; bounded in size."""

    def __init__(self, make, most: int):
        super().__init__()
        self.make, self.most = make, most

    def __missing__(self, word: str):
        ids = self.make(word)
        if len(word) <= LONGEST:
            if len(self) >= self.most:
                self.clear()
            self[word] = ids
        return ids


class Codec:
    """Encoder and decoder of one worker.

    A word that follows a single space is cut into pre-tokens in the same way
    wherever it stands, so whole words are remembered with their ids.  Words at
    whose ends further white space stands depend on what is beside them; a text
    with such a word is cut as a whole.
    """

    def __init__(self, rules: BpeRules, lexicon: Lexicon):
        self.rules, self.lexicon = rules, lexicon
        self.text_of = {i: str(i) for i in rules.token_bytes}
        self.of_piece = _Memo(self._piece, MEMO // 2)
        self.of_word = _Memo(self._word, MEMO)

    def _piece(self, piece: str) -> tuple[int, ...]:
        data = piece.encode()
        ids = self.lexicon.get(data) if len(data) <= LONGEST else None
        if ids is None:
            ids = self.rules.merge_ids(data)
        return (self.rules.special[piece],) if piece in self.rules.special else ids

    def _pieces(self, text: str) -> list[int]:
        return list(chain.from_iterable(map(self.of_piece.__getitem__, self.rules.pieces(text))))

    def _word(self, word: str) -> tuple[int, ...] | None:
        if not word or word[0].isspace() or word[-1].isspace():
            return None
        if word.isalpha():
            return self.of_piece[" " + word]
        if word[-1] in ".,!?:;" and word[:-1].isalpha():
            return self.of_piece[" " + word[:-1]] + self.of_piece[word[-1]]
        return tuple(self._pieces(" " + word))

    @cached_property
    def batch(self) -> BatchEncoder:
        return BatchEncoder(self.rules, self.lexicon)

    @cached_property
    def texts(self) -> pa.Array:
        """Every id as decimal text."""
        return pa.array(map(str, range(max(self.rules.token_bytes) + 1)), pa.string())

    @cached_property
    def raws(self) -> pa.Array:
        """What every id stands for."""
        known = self.rules.token_bytes
        return pa.array([known.get(i, b"") for i in range(max(known) + 1)], pa.binary())

    def _told(self, ids) -> tuple[int, str, bytes]:
        """Ids as their number, their decimal list, and what they decode to."""
        return len(ids), ",".join(map(self.text_of.__getitem__, ids)), b"".join(map(self.rules.token_bytes.__getitem__, ids))

    def _spelled(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array, pa.Array]:
        """Distinct words that follow a space: whether they depend on what is
        beside them, numbers of ids, their decimal lists, and what they decode to.

        Words of letters, also with one sign of punctuation behind them, are
        encoded together; the others one by one.
        """
        stems = pc.ascii_rtrim(words, ".,!?:;")
        behind = pc.subtract(pc.binary_length(words), pc.binary_length(stems)).to_numpy(zero_copy_only=False)
        simple = pc.utf8_is_alpha(stems).to_numpy(zero_copy_only=False) & (behind <= 1)
        at = np.flatnonzero(simple)
        coded = stems.take(pa.array(at)).dictionary_encode()
        spaced = pc.binary_join_element_wise("", coded.dictionary, " ")
        ends = np.frombuffer(spaced.buffers()[1], np.int32, len(spaced) + 1, 4 * spaced.offset).astype(np.int64)
        block = np.frombuffer(spaced.buffers()[2], np.uint8) if len(spaced) else np.empty(0, np.uint8)
        counts, flat = self.batch.encode(block, ends)
        parts = pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32())
        ids = pa.array(flat)
        spelled = pc.binary_join(pa.ListArray.from_arrays(parts, self.texts.take(ids)), ",").take(coded.indices)
        decoded = pc.binary_join(pa.ListArray.from_arrays(parts, self.raws.take(ids)), b"").take(coded.indices)
        counts = counts[coded.indices.to_numpy(zero_copy_only=False)]
        signed = np.flatnonzero(behind[at] == 1)
        if len(signed):
            signs = pc.utf8_slice_codeunits(words.take(pa.array(at[signed])), -1).to_pylist()
            told = {x: self._told(self.of_piece[x]) for x in set(signs)}
            counts[signed] += np.array([told[x][0] for x in signs])
            more = pa.array([told[x][1] for x in signs])
            plain = pa.array(np.flatnonzero(behind[at] == 0))
            order = pa.array(np.argsort(np.concatenate([plain.to_numpy(), signed])))
            spelled = pa.concat_arrays(
                [spelled.take(plain), pc.binary_join_element_wise(spelled.take(pa.array(signed)), more, ",")]
            ).take(order)
            more = pa.array([told[x][2] for x in signs], pa.binary())
            decoded = pa.concat_arrays(
                [decoded.take(plain), pc.binary_join_element_wise(decoded.take(pa.array(signed)), more, b"")]
            ).take(order)
        rest = np.flatnonzero(~simple)
        found = [self._word(w) for w in words.take(pa.array(rest)).to_pylist()]
        odd = np.zeros(len(words), bool)
        odd[rest] = [x is None for x in found]
        told = [self._told(x or ()) for x in found]
        order = np.argsort(np.concatenate([at, rest]))
        n = np.concatenate([counts, np.array([t[0] for t in told], np.int64)])[order]
        order = pa.array(order)
        spelled = pa.concat_arrays([spelled, pa.array([t[1] for t in told], pa.string())]).take(order)
        decoded = pa.concat_arrays([decoded, pa.array([t[2] for t in told], pa.binary())]).take(order)
        return odd, n, spelled, decoded

    def told(self, texts: pa.Array) -> tuple[np.ndarray, pa.Array, pa.Array]:
        """For each text: number of ids, their decimal list, and what they decode to.

        Each distinct word of the batch is encoded and decoded once; what the
        texts have of it is put together by Arrow.
        """
        words = pc.split_pattern(texts, " ")
        offsets = words.offsets.to_numpy(zero_copy_only=False).astype(np.int64)
        first, offsets = offsets[:-1], offsets - offsets[0]
        coded = words.flatten().dictionary_encode()
        codes = coded.indices.to_numpy(zero_copy_only=False).copy()
        odd, n, spelled, decoded = self._spelled(coded.dictionary)
        # the first word of a text has no space before it
        heads = words.values.take(pa.array(first)).dictionary_encode()
        codes[offsets[:-1]] = len(n) + heads.indices.to_numpy(zero_copy_only=False)
        names = heads.dictionary.to_pylist()
        alone = [not x or x[-1].isspace() for x in names]
        told = [self._told(() if a else self._pieces(x)) for a, x in zip(alone, names)]
        odd = np.concatenate([odd, np.array(alone, bool)])
        n = np.concatenate([n, np.array([t[0] for t in told], np.int64)])
        spelled = pa.concat_arrays([spelled, pa.array([t[1] for t in told], pa.string())])
        decoded = pa.concat_arrays([decoded, pa.array([t[2] for t in told], pa.binary())])
        whole = np.add.reduceat(odd[codes].astype(np.int64), offsets[:-1]) > 0
        for special in self.rules.special:
            whole |= pc.match_substring(texts, special).to_numpy(zero_copy_only=False)
        counts = np.add.reduceat(n[codes], offsets[:-1])
        taken = pa.array(codes)
        ends = pa.array(offsets.astype(np.int32))
        spelled = pc.binary_join(pa.ListArray.from_arrays(ends, spelled.take(taken)), ",")
        decoded = pc.binary_join(pa.ListArray.from_arrays(ends, decoded.take(taken)), b"")
        alone = np.flatnonzero(whole)
        if len(alone):
            found = [self._told(self._pieces(t)) for t in texts.take(pa.array(alone)).to_pylist()]
            counts[alone] = [f[0] for f in found]
            order = np.arange(len(texts))
            order[alone] = len(texts) + np.arange(len(alone))
            order = pa.array(order)
            spelled = pa.concat_arrays([spelled, pa.array([f[1] for f in found], pa.string())]).take(order)
            decoded = pa.concat_arrays([decoded, pa.array([f[2] for f in found], pa.binary())]).take(order)
        return counts, spelled, decoded

    def digests(self, texts: pa.Array) -> tuple[pa.Array, pa.Array, pa.Array]:
        """For each text: number of ids, digest of the ids, digest of the decoded text."""
        counts, spelled, decoded = self.told(texts)
        of_ids = [hashlib.sha256(x.as_buffer()).hexdigest() for x in spelled]
        of_text = [hashlib.sha256(x.as_py().decode("utf-8", "replace").encode()).hexdigest() for x in decoded]
        return pa.array(counts, pa.int64()), pa.array(of_ids), pa.array(of_text)

    def checked(self, texts: pa.Array) -> tuple[pa.Array, pa.Array, pa.Array]:
        """For each text: number of ids, the ids, and whether they decode to the text."""
        counts, spelled, decoded = self.told(texts)
        some = pc.split_pattern(spelled.filter(pa.array(counts > 0)), ",").flatten().cast(pa.int32())
        ends = pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32())
        same = pc.equal(decoded, texts.cast(pa.binary()))
        return pa.array(counts, pa.int64()), pa.ListArray.from_arrays(ends, some), same

    def encode(self, text: str) -> list[int]:
        if any(s in text for s in self.rules.special):
            return self._pieces(text)
        head, *words = text.split(" ")
        if head and head[-1].isspace():
            return self._pieces(text)
        try:
            rest = list(chain.from_iterable(map(self.of_word.__getitem__, words)))
        except TypeError:  # None: a word that cannot be taken by itself
            return self._pieces(text)
        return self._pieces(head) + rest if head else rest

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.rules.token_bytes.__getitem__, ids)).decode("utf-8", "replace")


def word_counts(docs: DataFrame) -> DataFrame:
    """``word, n`` of every white-space word of all texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter[str] = Counter()

        def flush() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays(
                [pa.array(list(seen.keys()), pa.string()), pa.array(list(seen.values()), pa.int64())], names=["word", "n"]
            )
            seen.clear()
            return out

        for batch in batches:
            for value in batch.column(0):
                seen.update(value.as_py().split())
                if len(seen) > COUNTED:
                    yield flush()
        yield flush()

    return (
        doc_text(docs).select("text").mapInArrow(trimmed(run), "word string, n long")
        .groupBy("word").agg(F.sum("n").alias("n"))
    )


def _step(n):
    """Counts within three per cent of each other, as one number; exact below 33."""
    return F.floor(F.log(n.cast("double")) / F.log(F.lit(1.03)))


def build_lexicon(docs: DataFrame, rules: BpeRules, n_words: int = LEXICON_WORDS) -> bytes:
    """Compile the most frequent words, at most ``n_words`` of them.

    Words are taken by steps of their count, the highest first, so what reaches
    the driver is bounded by ``n_words`` and by the number of steps.
    """
    short = F.octet_length("word") < LONGEST
    counts = materialise(word_counts(docs).where(short & (F.col("n") > 1)), "words")
    # words of about the same count enter together, while there is room for all of them
    steps = counts.groupBy(_step(F.col("n")).alias("step")).agg(F.count(F.lit(1)).alias("words"))
    room, least = n_words, None
    for row in sorted(steps.collect(), reverse=True):
        room -= row["words"]
        if room < 0:
            break
        least = row["step"]
    top = [] if least is None else counts.where(_step(F.col("n")) >= least).select("word").collect()
    words: dict[bytes, tuple[int, ...]] = {}
    for row in top:
        for piece in rules.pieces(" " + row["word"]):
            data = piece.encode()
            if piece not in rules.special and data not in words:
                words[data] = rules.merge_ids(data)
    return compile_lexicon(words)


def publish(spark: SparkSession, block: bytes) -> str:
    """Write a lexicon to the shared folder and give it to all executors."""
    path = shared_path(spark, "lexicon")
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    out = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).create(where)
    try:
        out.write(bytearray(block))
    finally:
        out.close()
    spark.sparkContext.addFile(path)
    return path.rpartition("/")[2]


_open: dict[str, Codec] = {}


def _codec(name: str, shipped) -> Codec:
    """The codec of this worker process; it outlives a task."""
    if name not in _open:
        _open.clear()
        _open[name] = Codec(BpeRules(shipped.value), map_file(SparkFiles.get(name)))
    _open[name].of_word.clear()
    _open[name].of_piece.clear()
    return _open[name]


class BpeCodec:
    """Lexicon and rules, ready to be used on any number of DataFrames."""

    def __init__(self, fit_on: DataFrame, tokenizer_path: str, n_words: int = LEXICON_WORDS):
        data = read_file(tokenizer_path)
        spark = fit_on.sparkSession
        self.shipped = spark.sparkContext.broadcast(data)
        self.name = publish(spark, build_lexicon(fit_on, BpeRules(data), n_words))

    def _opener(self):
        shipped, name = self.shipped, self.name
        return lambda: _codec(name, shipped)

    def encode(self, docs: DataFrame) -> DataFrame:
        """``doc_id, n_tokens, ids`` of every row."""
        opened = self._opener()

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            codec = opened()
            for batch in batches:
                for part in sliced(batch, 1, SLICE):
                    ids = [codec.encode(t) for t in part.column(1).to_pylist()]
                    yield pa.RecordBatch.from_arrays(
                        [part.column(0), pa.array(map(len, ids), pa.int64()), pa.array(ids, pa.list_(pa.int32()))],
                        names=["doc_id", "n_tokens", "ids"],
                    )

        return doc_text(docs).mapInArrow(trimmed(run), "doc_id long, n_tokens long, ids array<int>")

    def encode_checked(self, docs: DataFrame) -> DataFrame:
        """``encode`` with ``decodes``: whether decoding the ids gives the text back."""
        opened = self._opener()

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            codec = opened()
            for batch in batches:
                for part in sliced(batch, 1, SLICE):
                    yield pa.RecordBatch.from_arrays(
                        [part.column(0), *codec.checked(part.column(1))], names=["doc_id", "n_tokens", "ids", "decodes"]
                    )

        return doc_text(docs).mapInArrow(trimmed(run), "doc_id long, n_tokens long, ids array<int>, decodes boolean")

    def decode(self, encoded: DataFrame) -> DataFrame:
        """``doc_id, text`` from ``doc_id, ids``; null ids give an empty text."""
        opened = self._opener()

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            codec = opened()
            for batch in batches:
                texts = [codec.decode(x.as_py() or []) for x in batch.column(1)]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

        return encoded.select("doc_id", "ids").mapInArrow(trimmed(run), "doc_id long, text string")

    def round_trip(self, docs: DataFrame) -> DataFrame:
        """Encode and decode in one pass; digests of the ids and of the text."""
        opened = self._opener()

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            codec = opened()
            for batch in batches:
                for part in sliced(batch, 1, 12 << 20):
                    yield pa.RecordBatch.from_arrays(
                        [part.column(0), *codec.digests(part.column(1))],
                        names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
                    )

        return doc_text(docs).mapInArrow(trimmed(run), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
