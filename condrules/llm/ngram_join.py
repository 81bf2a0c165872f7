"""Jaccard join on word shingles with adaptive multi-match prefixes.

A document is the set of its distinct five-word shingles (hashed); two link when
``100 * |x & y| >= 80 * |x | y|``.  With the tokens of every set in one global
order, rare first, linked sets share at least ``l`` tokens among the first
``n - ceil(0.8 n) + l`` of each, for every ``l`` up to the
overlap they need, ``ceil(0.8 n)`` of the larger.  A longer prefix costs a longer
scan of posting lists and asks for more shared tokens, so fewer pairs are
verified; each document takes the ``l`` of least estimated cost.

How the work is laid out:

1. *Tokens.*  Tasks cut texts into chunks of some two million tokens, drop exact
   copies inside the chunk, and hand each token range ("bucket") one sorted,
   packed block per chunk.  A token that many documents of a chunk share is
   handed on once, with its count.
2. *Frequencies.*  A bucket counts its tokens over all chunks and answers each
   chunk with the tokens that at least two documents have.  Only those can be
   shared, so tokens of one document end here.  Where the input asks for more
   than ``FANOUT`` ranges, blocks go there in two passes: tasks merge the blocks
   of many chunks for one wide range before they cut it, count common tokens
   anew, and take the answers apart again, so blocks keep their size and their
   number grows as the input does.
3. *Survivors.*  A chunk puts the answers together.  A document of which less
   than 80 % of the tokens occur elsewhere has no partner; the others keep their
   shared tokens, ordered by frequency, and are written to the shared folder.
4. *Clusters.*  Equal sets form classes with one representative.  Every posting
   list of the prefixes ties its members to its smallest member, which takes as
   many rows as the list has, and components of these ties are clusters: no link
   leaves a cluster.
5. *Join.*  A cluster is joined in memory, with adaptive prefixes, by one task;
   one with too many members or tokens is split into blocks and each pair of
   blocks is a unit of its own.  A unit returns a spanning forest of its verified
   links: less links than members, and the same components.
6. Components of all links give the result.

No pairs of a group are ever written out, and a token or a group of copies of
any share is spread over chunks, salted ranges and units.  Chunks are named by
partition and order, so an input that is not read from files as it stands is
written first: a task that runs again sees the same rows.

Defined results: a null text, or one without words, is an empty set: 0 shingles,
linked with nothing; fewer than five words are one shingle; a null ``doc_id``
links with nothing and has a null component; repeated rows are exact copies; ties of cost take the shorter prefix; an empty table gives an
empty result; other columns are ignored by ``components_of``.
"""

from __future__ import annotations

import hashlib
import math
import struct
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condrules.llm.common import doc_text, fresh, materialise, repeatable, sliced, text_bytes, trimmed
from condrules.llm.components import connected_components

WORDS = 5
#: Similarity bound as a fraction of 100.
PERCENT = 80
CHUNK_TOKENS = 2_000_000
CHUNK_DOCS = 60_000
#: Bytes of text that are cut into shingles at once.
SLICE = 8 << 20
#: Documents of one chunk that share a token before it is handed on by count.
COMMON = 64
#: Input bytes for each token range.
RANGE_BYTES = 4 << 20
MIN_RANGES = 256
#: Most ranges that a block is cut into at once.
FANOUT = 8192
#: Input bytes behind one merged block of the first of two passes.
MERGE_BYTES = 16 << 20
#: Members and tokens of one block of a cluster.
BLOCK_DOCS = 384
BLOCK_TOKENS = 2_000_000
#: Longest extension of a prefix that is tried.
MAX_MATCHES = 16
#: Cost of comparing one token in verification, relative to one posting scanned.
VERIFY_COST = 0.5

_U = np.uint64
_EMPTY = np.empty(0, _U)


# ---- shingles ---------------------------------------------------------------


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(32))) * _U(0xD6E8FEB86659FD93)
    x = (x ^ (x >> _U(29))) * _U(0xA0761D6478BD642F)
    return x ^ (x >> _U(32))


def shingle_sets(texts: pa.Array, size: int = WORDS) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    words = pc.ascii_split_whitespace(pc.ascii_lower(texts))
    flat, owner = words.flatten(), pc.list_parent_indices(words)
    real = pc.greater(pc.binary_length(flat), 0)
    coded = flat.filter(real).dictionary_encode()
    owner = owner.filter(real).to_numpy(zero_copy_only=False)
    names = np.asarray(coded.dictionary.to_pandas(), dtype=object)
    hashes = pd.util.hash_array(names, categorize=False) if len(names) else _EMPTY
    word = hashes[coded.indices.to_numpy(zero_copy_only=False)]
    counts = np.bincount(owner, minlength=len(texts)) if len(owner) else np.zeros(len(texts), np.int64)
    ends = np.cumsum(counts)
    rolled = word[: max(0, len(word) - size + 1)].copy()
    for k in range(1, size):
        rolled = _mix(rolled) + word[k : k + len(rolled)]
    rolled = _mix(rolled)
    sets = []
    for n, end in zip(counts.tolist(), ends.tolist()):
        if n >= size:
            sets.append(np.unique(rolled[end - n : end - size + 1]))
        elif n:
            whole = hashlib.blake2b(bytes([n]) + word[end - n : end].tobytes(), digest_size=8).digest()
            sets.append(np.frombuffer(whole, _U))
        else:
            sets.append(_EMPTY)
    return sets


# ---- packed blocks ----------------------------------------------------------


def _pack(*arrays: np.ndarray) -> bytes:
    """Arrays as one compressed block, byte plane by byte plane."""
    parts = [struct.pack("<I", len(arrays))]
    for a in arrays:
        planes = np.ascontiguousarray(a.view(np.uint8).reshape(len(a), a.dtype.itemsize).T)
        parts += [struct.pack("<2sI", a.dtype.str[1:].encode(), len(a)), planes.tobytes()]
    raw = b"".join(parts)
    return struct.pack("<I", len(raw)) + pa.Codec("zstd", compression_level=1).compress(raw, asbytes=True)


def _unpack(block: bytes) -> list[np.ndarray]:
    (size,) = struct.unpack_from("<I", block)
    raw = pa.Codec("zstd").decompress(block[4:], size, asbytes=True)
    (count,), at, out = struct.unpack_from("<I", raw), 4, []
    for _ in range(count):
        kind, n = struct.unpack_from("<2sI", raw, at)
        dtype = np.dtype("<" + kind.decode())
        at += 6
        planes = np.frombuffer(raw, np.uint8, n * dtype.itemsize, at).reshape(dtype.itemsize, n)
        out.append(np.ascontiguousarray(planes.T).view(dtype).reshape(n))
        at += n * dtype.itemsize
    return out


def _pack_sorted(values: np.ndarray, *others: np.ndarray) -> bytes:
    """Like ``_pack``; the first array is sorted and kept as differences."""
    steps = np.diff(values, prepend=_U(0))
    first, rest = steps[:1], steps[1:]
    if not len(rest) or rest.max() < 1 << 32:
        rest = rest.astype(np.uint32)
    return _pack(first, rest, *others)


def _unpack_sorted(block: bytes) -> list[np.ndarray]:
    first, rest, *others = _unpack(block)
    return [np.cumsum(np.concatenate([first, rest.astype(_U)]), dtype=_U), *others]


# ---- steps 1 to 3 -----------------------------------------------------------

_TOKENS, _CHUNK, _CELL = 0, 1, 2
_WIRE = "bucket int, chunk long, kind int, block binary"


#: Stands for a null ``doc_id``; such a row links with nothing.
_NO_ID = -(1 << 63)


class _Chunk:
    def __init__(self):
        self.ids: list[int] = []
        self.sizes: list[int] = []
        self.digests: list[bytes] = []
        self.place: list[int] = []  # index of the distinct set, or -1 for a copy
        self.sets: list[np.ndarray] = []
        self.known: set[bytes] = set()
        self.tokens = 0

    def add(self, doc_id: int, tokens: np.ndarray) -> None:
        digest = hashlib.blake2b(tokens.tobytes(), digest_size=16).digest()
        self.ids.append(doc_id)
        self.sizes.append(len(tokens))
        self.digests.append(digest)
        if len(tokens) and doc_id != _NO_ID and digest not in self.known:
            self.known.add(digest)
            self.place.append(len(self.sets))
            self.sets.append(tokens)
            self.tokens += len(tokens)
        else:
            self.place.append(-1)

    def rows(self, number: int, n_ranges: int, common_from: int) -> pa.RecordBatch:
        flat = np.concatenate([_EMPTY, *self.sets])
        owner = np.repeat(np.arange(len(self.sets), dtype=_U), np.array([len(x) for x in self.sets], np.int64))
        keys = np.sort((flat >> _U(16) << _U(16)) | owner)
        token, owner = keys >> _U(16), (keys & _U(0xFFFF)).astype(np.uint16)
        new = np.flatnonzero(np.diff(token, prepend=~_U(0)))
        runs = np.diff(new, append=len(token))
        often = runs >= common_from
        is_common = np.repeat(often, runs)
        common, counts = token[new][often], runs[often].astype(np.uint32)
        common_owner = owner[is_common]
        token, owner = token[~is_common], owner[~is_common]
        cuts = (np.arange(1, n_ranges, dtype=_U) << _U(32)) // _U(n_ranges)
        light = [0, *np.searchsorted(token >> _U(16), cuts), len(token)]
        heavy = [0, *np.searchsorted(common >> _U(16), cuts), len(common)]
        buckets, blocks, kinds = [], [], []
        for b in range(n_ranges):
            i, j, k, m = light[b], light[b + 1], heavy[b], heavy[b + 1]
            if i < j or k < m:
                buckets.append(b)
                kinds.append(_TOKENS)
                blocks.append(_join(_pack_sorted(token[i:j], owner[i:j]), _pack(common[k:m], counts[k:m])))
        documents = _pack(
            np.array(self.ids, np.int64), np.array(self.sizes, np.int64), np.array(self.place, np.int32),
            np.frombuffer(b"".join(self.digests), np.uint8), common, counts, common_owner,
        )
        part, nth = divmod(number, 1 << 32)
        buckets.append((part * 97 + nth) % n_ranges)
        kinds.append(_CHUNK)
        blocks.append(documents)
        return pa.RecordBatch.from_arrays(
            [pa.array(buckets, pa.int32()), pa.array([number] * len(buckets), pa.int64()), pa.array(kinds, pa.int32()), pa.array(blocks, pa.binary())],
            names=["bucket", "chunk", "kind", "block"],
        )


def _join(a: bytes, b: bytes) -> bytes:
    return struct.pack("<I", len(a)) + a + b


def _part(block: bytes) -> tuple[bytes, bytes]:
    (n,) = struct.unpack_from("<I", block)
    return block[4 : 4 + n], block[4 + n :]


def _chunker(n_ranges: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        base, made, chunk = TaskContext.get().partitionId() << 32, 0, _Chunk()
        for batch in batches:
            for part in sliced(batch, 1, SLICE):
                for doc_id, tokens in zip(part.column(0).to_pylist(), shingle_sets(part.column(1))):
                    chunk.add(doc_id, tokens)
                    if chunk.tokens >= CHUNK_TOKENS or len(chunk.ids) >= CHUNK_DOCS:
                        yield chunk.rows(base + made, n_ranges, COMMON)
                        made, chunk = made + 1, _Chunk()
        if chunk.ids:
            yield chunk.rows(base + made, n_ranges, COMMON)

    return run


_ANSWER = pa.schema([("chunk", pa.int64()), ("kind", pa.int32()), ("block", pa.binary())])


def _frequencies(group: pa.Table) -> pa.Table:
    """Answer each chunk with its tokens that two or more documents have."""
    chunks, kinds, out = [], [], []
    asked = []
    for chunk, kind, block in zip(*(group.column(c).to_pylist() for c in ("chunk", "kind", "block"))):
        if kind != _TOKENS:
            chunks.append(chunk)
            kinds.append(kind)
            out.append(block)
        else:
            light, heavy = _part(block)
            asked.append((chunk, *_unpack_sorted(light), *_unpack(heavy)))
    every = np.sort(np.concatenate([_EMPTY, *(a[1] for a in asked)]))
    common = np.concatenate([_EMPTY, *(a[3] for a in asked)])
    weight = np.concatenate([np.empty(0, np.uint32), *(a[4] for a in asked)])
    shared = np.unique(np.concatenate([every[1:][every[1:] == every[:-1]], common]))
    df = np.searchsorted(every, shared, "right") - np.searchsorted(every, shared, "left")
    if len(common):
        np.add.at(df, np.searchsorted(shared, common), weight)
    df = np.minimum(df, 0xFFFFFFFF).astype(np.uint32)
    for chunk, token, owner, heavy, _ in asked:
        if not len(shared):
            break
        at = np.minimum(np.searchsorted(shared, token), len(shared) - 1)
        hit = shared[at] == token
        if hit.any() or len(heavy):
            chunks.append(chunk)
            kinds.append(_TOKENS)
            out.append(
                _join(
                    _pack_sorted(token[hit], owner[hit], df[at[hit]]), _pack(heavy, df[np.searchsorted(shared, heavy)])
                )
            )
    return pa.table([chunks, kinds, out], schema=_ANSWER)


def _merger(n_wide: int, n_narrow: int, n_groups: int):
    """Blocks of many chunks for one wide range, as one block for each narrow range.

    Merged blocks name a token's place by ``index of the chunk << 16 | owner``.
    What the way back needs, the chunks and the places of common tokens, follows
    the blocks in one ``_CELL`` row.
    """

    def run(key: tuple, group: pa.Table) -> pa.Table:
        wide, cell = key[0].as_py(), key[0].as_py() * n_groups + key[1].as_py()
        first, last = (wide << 32) // n_wide, ((wide + 1) << 32) // n_wide
        buckets, kinds, blocks, parts = [], [], [], []
        home = wide * n_narrow + key[1].as_py() % n_narrow
        for chunk, kind, block in zip(*(group.column(c).to_pylist() for c in ("chunk", "kind", "block"))):
            if kind == _CHUNK:
                buckets.append(home)
                kinds.append(_CHUNK)
                blocks.append(struct.pack("<q", chunk) + block)
            else:
                parts.append((chunk, block))
        parts.sort()
        token, tag = [_EMPTY], [np.empty(0, np.uint32)]
        heavy, weight, heavy_of = [_EMPTY], [np.empty(0, np.int64)], [np.empty(0, np.uint32)]
        for i, (_, block) in enumerate(parts):
            light, common = _part(block)
            t, owner = _unpack_sorted(light)
            token.append(t)
            tag.append(owner.astype(np.uint32) | np.uint32(i << 16))
            t, counts = _unpack(common)
            heavy.append(t)
            weight.append(counts.astype(np.int64))
            heavy_of.append(np.full(len(t), i, np.uint32))
        token, tag, heavy, weight, heavy_of = (np.concatenate(x) for x in (token, tag, heavy, weight, heavy_of))
        order = np.lexsort((tag, token))
        token, tag = token[order], tag[order]
        new = np.flatnonzero(np.diff(token, prepend=~_U(0)))
        runs = np.diff(new, append=len(token))
        often = (runs >= COMMON) | np.isin(token[new], heavy)
        much = np.unique(np.concatenate([token[new][often], heavy]))
        counts = np.zeros(len(much), np.int64)
        counts[np.searchsorted(much, token[new][often])] = runs[often]
        np.add.at(counts, np.searchsorted(much, heavy), weight)
        counts = np.minimum(counts, 0xFFFFFFFF).astype(np.uint32)
        stays = np.repeat(often, runs)
        about = _pack(np.array([c for c, _ in parts], np.int64), token[stays], tag[stays], heavy, heavy_of)
        buckets.append(home)
        kinds.append(_CELL)
        blocks.append(about)
        token, tag = token[~stays], tag[~stays]
        cuts = np.array([first + (last - first) * f // n_narrow for f in range(1, n_narrow)], _U)
        at = [0, *np.searchsorted(token >> _U(16), cuts), len(token)]
        of_much = [0, *np.searchsorted(much >> _U(16), cuts), len(much)]
        for f in range(n_narrow):
            i, j, k, m = at[f], at[f + 1], of_much[f], of_much[f + 1]
            if i < j or k < m:
                buckets.append(wide * n_narrow + f)
                kinds.append(_TOKENS)
                blocks.append(_join(_pack_sorted(token[i:j], tag[i:j]), _pack(much[k:m], counts[k:m])))
        return pa.table(
            [pa.array(buckets, pa.int32()), pa.array([cell] * len(buckets), pa.int64()), pa.array(kinds, pa.int32()), pa.array(blocks, pa.binary())],
            names=["bucket", "chunk", "kind", "block"],
        )

    return run


def _taken_apart(group: pa.Table) -> pa.Table:
    """The answers to a merged block, as answers to each of its chunks."""
    chunks, kinds, out = [], [], []
    token, tag, df = [_EMPTY], [np.empty(0, np.uint32)], [np.empty(0, np.uint32)]
    much, much_df, about = [_EMPTY], [np.empty(0, np.uint32)], None
    for kind, block in zip(group.column("kind").to_pylist(), group.column("block").to_pylist()):
        if kind == _CHUNK:
            chunks.append(struct.unpack_from("<q", block)[0])
            kinds.append(kind)
            out.append(block[8:])
        elif kind == _CELL:
            about = _unpack(block)
        else:
            light, common = _part(block)
            for into, x in zip((token, tag, df), _unpack_sorted(light)):
                into.append(x)
            for into, x in zip((much, much_df), _unpack(common)):
                into.append(x)
    names, kept, kept_tag, heavy, heavy_of = about
    much, much_df = np.concatenate(much), np.concatenate(much_df)
    order = np.argsort(much)
    much, much_df = much[order], much_df[order]
    token = np.concatenate([*token, kept])
    tag = np.concatenate([*tag, kept_tag])
    df = np.concatenate([*df, much_df[np.searchsorted(much, kept)]])
    order = np.lexsort((token, tag >> np.uint32(16)))
    token, tag, df = token[order], tag[order], df[order]
    ends = np.searchsorted(tag >> np.uint32(16), np.arange(len(names) + 1))
    of_heavy = np.searchsorted(heavy_of, np.arange(len(names) + 1))
    heavy_df = much_df[np.searchsorted(much, heavy)]
    for i, name in enumerate(names.tolist()):
        a, b, k, m = ends[i], ends[i + 1], of_heavy[i], of_heavy[i + 1]
        if a < b or k < m:
            chunks.append(name)
            kinds.append(_TOKENS)
            owner = (tag[a:b] & np.uint32(0xFFFF)).astype(np.uint16)
            out.append(_join(_pack_sorted(token[a:b], owner, df[a:b]), _pack(heavy[k:m], heavy_df[k:m])))
    return pa.table([chunks, kinds, out], schema=_ANSWER)


_SETS = pa.schema(
    [("doc_id", pa.int64()), ("n", pa.int64()), ("digest", pa.binary()), ("tokens", pa.binary()), ("dfs", pa.binary())]
)


def _survivors(group: pa.Table) -> pa.Table:
    """The documents of a chunk, and the shared tokens of those with enough."""
    token, owner, df = [_EMPTY], [np.empty(0, np.uint16)], [np.empty(0, np.uint32)]
    heavy, heavy_df, about = [_EMPTY], [np.empty(0, np.uint32)], None
    for kind, block in zip(group.column("kind").to_pylist(), group.column("block").to_pylist()):
        if kind == _CHUNK:
            about = _unpack(block)
        else:
            light, common = _part(block)
            for into, x in zip((token, owner, df), _unpack_sorted(light)):
                into.append(x)
            for into, x in zip((heavy, heavy_df), _unpack(common)):
                into.append(x)
    ids, sizes, place, digests, common, counts, common_owner = about
    digests = digests.tobytes()
    # ranges answer in any order; the chunk's own list of common tokens is sorted
    known, known_df = np.concatenate(heavy), np.concatenate(heavy_df)
    order = np.argsort(known)
    of_common = known_df[order][np.searchsorted(known[order], common)] if len(common) else known_df[:0]
    token = np.concatenate([*token, np.repeat(common, counts)])
    owner = np.concatenate([*owner, common_owner])
    df = np.concatenate([*df, np.repeat(of_common, counts)])
    order = np.lexsort((token, df, owner))
    token, owner, df = token[order], owner[order], df[order]
    n_sets = int(place.max(initial=-1)) + 1
    ends = np.searchsorted(owner, np.arange(n_sets + 1))
    rows = []
    for i, (doc_id, n, p) in enumerate(zip(ids.tolist(), sizes.tolist(), place.tolist())):
        a, b = (ends[p], ends[p + 1]) if p >= 0 else (0, 0)
        keep = b > a and 100 * (b - a) >= PERCENT * n
        rows.append(
            (doc_id, n, digests[16 * i : 16 * i + 16], token[a:b].tobytes() if keep else None, df[a:b].tobytes() if keep else None)
        )
    return pa.table(list(map(list, zip(*rows))), schema=_SETS)


def shingle_table(docs: DataFrame) -> DataFrame:
    """``doc_id, n, digest, tokens, dfs``; tokens only of possible partners."""
    texts = repeatable(doc_text(docs).withColumn("doc_id", F.coalesce("doc_id", F.lit(_NO_ID))), "texts")
    size = text_bytes(docs)
    n_ranges = max(MIN_RANGES, size // RANGE_BYTES)
    answer = "chunk long, kind int, block binary"
    if n_ranges <= FANOUT:
        asked = texts.mapInArrow(trimmed(_chunker(n_ranges)), _WIRE)
        answered = asked.groupBy("bucket").applyInArrow(_frequencies, answer)
    else:
        n_wide = math.isqrt(n_ranges - 1) + 1
        n_narrow = -(-n_ranges // n_wide)
        n_groups = max(1, size // (MERGE_BYTES * n_wide))
        asked = texts.mapInArrow(trimmed(_chunker(n_wide)), _WIRE)
        group = F.pmod(F.xxhash64("chunk"), F.lit(n_groups)).alias("cell")
        merged = asked.groupBy("bucket", group).applyInArrow(_merger(n_wide, n_narrow, n_groups), _WIRE)
        answered = merged.groupBy("bucket").applyInArrow(_frequencies, answer)
        answered = answered.groupBy("chunk").applyInArrow(_taken_apart, answer)
    return answered.groupBy("chunk").applyInArrow(
        _survivors, "doc_id long, n long, digest binary, tokens binary, dfs binary"
    )


# ---- steps 4 and 5 ----------------------------------------------------------


def needed(n: int) -> int:
    """Least overlap of a set of ``n`` with any partner."""
    return -(-PERCENT * n // 100)


def _postings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        token, node = [_EMPTY], []
        for k, n, block in zip(*(batch.column(i).to_pylist() for i in range(3))):
            own = np.frombuffer(block, _U)
            take = own[: max(0, n - needed(n) + 1 - (n - len(own)))]
            token.append(take)
            node += [k] * len(take)
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.concatenate(token).astype(np.int64)), pa.array(node, pa.int64())], names=["token", "node"]
        )


def _ranges(starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """All positions of several ranges, one after another."""
    sizes = ends - starts
    return np.repeat(starts - np.cumsum(sizes) + sizes, sizes) + np.arange(sizes.sum())


def adaptive_links(sizes: list[int], sets: list[np.ndarray], side: list[int] | None = None) -> list[tuple[int, int]]:
    """A spanning forest of the links among some sets, as pairs of indices.

    ``sets`` hold the tokens that may be shared, in the global order; ``sizes``
    the full set sizes.  With ``side``, only pairs of different sides count.
    """
    m = len(sets)
    n = np.array(sizes, np.int64)
    own = np.array([len(x) for x in sets], np.int64)
    off = np.concatenate([[0], np.cumsum(own)])
    _, local = np.unique(np.concatenate([_EMPTY, *sets]), return_inverse=True)
    owner = np.repeat(np.arange(m), own)
    rank = np.empty(m, np.int64)
    by_size = np.lexsort((np.arange(m), n))
    rank[by_size] = np.arange(m)
    least = -(-PERCENT * n // 100)
    # the match count from which on a token belongs to its set's prefix
    tier = np.maximum(1, np.arange(len(local)) - off[owner] + (n - own)[owner] - (n - least)[owner] + 1)
    entry = np.flatnonzero(tier <= MAX_MATCHES)
    entry = entry[np.lexsort((rank[owner[entry]], local[entry]))]
    n_tokens = int(local.max(initial=-1)) + 1
    lists = np.searchsorted(local[entry], np.arange(n_tokens + 1))
    length = np.diff(lists)
    # cost of each match count: postings scanned, and tokens compared afterwards
    scan = np.concatenate([[0], np.cumsum(length[local])])
    tries = np.arange(1, MAX_MATCHES + 1)
    reach = np.clip((n - least)[:, None] + tries - (n - own)[:, None], 0, own[:, None])
    scanned = scan[off[:-1, None] + reach] - scan[off[:-1]][:, None]
    found = np.minimum(scanned / tries, m)
    cost = scanned + VERIFY_COST * found * own.mean() if m else scanned
    # more matches than the least overlap may not be asked for
    best = np.argmin(np.where(tries > np.maximum(1, least)[:, None], np.inf, cost), axis=1)
    sides = None if side is None else np.array(side)
    root = list(range(m))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    links = []
    marked = np.zeros(n_tokens, bool)
    for x in by_size.tolist():
        matches = int(best[x]) + 1
        prefix = local[off[x] : off[x] + reach[x, best[x]]]
        if not len(prefix):
            continue
        at = entry[_ranges(lists[prefix], lists[prefix + 1])]
        y = owner[at]
        fits = (rank[y] < rank[x]) & (tier[at] <= matches) & (100 * n[y] >= PERCENT * n[x])
        if sides is not None:
            fits &= sides[y] != sides[x]
        hits = np.bincount(y[fits], minlength=m)
        near = np.flatnonzero(hits >= matches)
        if not len(near):
            continue
        mine = local[off[x] : off[x + 1]]
        marked[mine] = True
        same = np.add.reduceat(marked[local[_ranges(off[near], off[near + 1])]].astype(np.int64), np.cumsum(own[near]) - own[near])
        marked[mine] = False
        for z in near[100 * same >= PERCENT * (n[x] + n[near] - same)].tolist():
            a, b = find(x), find(z)
            if a != b:
                root[a] = b
                links.append((x, z))
    return links


_LINKS = pa.schema([("u", pa.int64()), ("v", pa.int64())])


def _join_unit(group: pa.Table) -> pa.Table:
    nodes = group.column("node").to_pylist()
    sets = [np.frombuffer(b, _U) for b in group.column("tokens").to_pylist()]
    low, high = group.column("low")[0].as_py(), group.column("high")[0].as_py()
    side = None if low == high else group.column("block").to_pylist()
    links = adaptive_links(group.column("n").to_pylist(), sets, side)
    return pa.table([[nodes[a] for a, _ in links], [nodes[b] for _, b in links]], schema=_LINKS)


def _units(members: DataFrame) -> DataFrame:
    """Rows of clusters, once for each pair of blocks they belong to."""
    sizes = members.groupBy("cluster").agg(
        F.greatest(
            F.ceil(F.count(F.lit(1)) / BLOCK_DOCS), F.ceil(F.sum(F.octet_length("tokens")) / (8 * BLOCK_TOKENS))
        ).cast("int").alias("blocks")
    )
    split = members.join(sizes, "cluster").withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    return split.select("*", other.alias("other")).select(
        "cluster", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"),
        "block", "node", "n", "tokens",
    )


def links_of(sets: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Classes of equal sets (``digest, node``), and links between their nodes."""
    classes = sets.where((F.col("n") > 0) & (F.col("doc_id") != _NO_ID)).groupBy("digest").agg(F.min("doc_id").alias("node"))
    chosen = (
        sets.where("tokens is not null")
        .groupBy("digest").agg(F.min(F.struct("doc_id", "n", "tokens")).alias("s"))
        .select("digest", "s.n", "s.tokens")
    )
    nodes = materialise(chosen.join(classes, "digest").select("node", "n", "tokens"), "nodes")
    posted = materialise(nodes.mapInArrow(trimmed(_postings), "token long, node long"), "postings")
    hubs = posted.groupBy("token").agg(F.min("node").alias("hub"), F.count(F.lit(1)).alias("k")).where("k > 1")
    ties = posted.join(hubs.select("token", "hub"), "token").select(F.col("node").alias("u"), F.col("hub").alias("v"))
    clusters = connected_components(ties, "clusters")
    members = nodes.join(clusters.select("node", F.col("component").alias("cluster")), "node")
    # dealt by unit: left to itself, the plan keeps all units of a cluster together
    units = _units(members).repartition("cluster", "low", "high")
    links = units.groupBy("cluster", "low", "high").applyInArrow(_join_unit, "u long, v long")
    return classes, links


def components_of(docs: DataFrame) -> DataFrame:
    """``doc_id, n_shingles, component_id`` of every row of ``docs``."""
    sets = materialise(shingle_table(docs), "sets")
    classes, links = links_of(sets)
    joined = connected_components(links, "links")
    labels = classes.join(joined, "node", "left").select("digest", F.coalesce("component", "node").alias("label"))
    return (
        sets.select("doc_id", "n", "digest")
        .join(labels, "digest", "left")
        .select(
            F.nullif("doc_id", F.lit(_NO_ID)).alias("doc_id"),
            F.col("n").alias("n_shingles"),
            F.when(F.col("doc_id") == _NO_ID, None)
            .when(F.col("n") > 0, F.col("label"))
            .otherwise(F.col("doc_id"))
            .alias("component_id"),
        )
    )


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose document is the first of its component.

    Repeated rows of one ``doc_id`` are the same document, of which one stays;
    rows without a ``doc_id`` stay.
    """
    first = components_of(docs).where("doc_id = component_id").select(F.col("doc_id").alias("k")).distinct()
    key = fresh(docs, "first")
    named = docs.where("doc_id is not null")
    kept = named.join(first.withColumnRenamed("k", key), named["doc_id"] == F.col(key), "left_semi")
    return kept.dropDuplicates(["doc_id"]).unionByName(docs.where("doc_id is null"))
