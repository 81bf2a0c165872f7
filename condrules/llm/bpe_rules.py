"""Vocabulary files, pre-tokens and exact merging for byte-level BPE.

The file format is the public ``tokenizers`` JSON with a ``ByteLevel``
pre-tokenizer.  ``BpeRules`` holds what every worker needs; it is built from the
file's bytes, which the driver reads once and ships as a broadcast (the size of
a vocabulary file, checked against ``MAX_FILE``).
"""

from __future__ import annotations

import heapq
import json
import re

import regex

#: A vocabulary file beyond this is refused: it is sent to every worker.
MAX_FILE = 64 << 20

#: Pre-tokens up to this many bytes are merged without a heap where ids are made.
SHORT = 48

# The pre-token pattern of byte-level vocabularies.
PRETOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

# White space as Unicode defines it (``regex`` adds four separators).
SPACE = r"\t\n\x0b\x0c\r\x20\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"

# Letters and numbers of Unicode versions after the vocabulary library's.
LATER = (
    "558 58b-58c 88f c5c cdc 208f 209d-209f a7ce-a7cf a7d2 a7d4 a7dd a7e2 a7f1 ab6c-ab6d 107bb-107bf 10940-10959 "
    "10ec5-10ec7 10ed9-10eee 11b0a 11db0-11ddb 11de0-11de9 11df1 1246f 12475-1247f 12550-12686 16ea0-16eb8 "
    "16ebb-16ed3 16ff2-16ff6 187f8-187ff 18cd6-18cda 18d09-18d20 18d80-18df2 18e00-19191 191a0-191d2 1b123-1b128 "
    "1b168 1d6a6 1df1f-1df24 1df2b-1df81 1df90-1df96 1dfcd-1dfff 1e6c0-1e6de 1e6e0-1e6e2 1e6e4-1e6e5 1e6e7-1e6ed "
    "1e6f0-1e6f4 1e6fe-1e6ff 2b73a-2b73f 2b81e 2cea2-2cead 323b0-33479 3d000-3fc3f"
)


def _later() -> str:
    ends = (part.partition("-") for part in LATER.split())
    return "".join(f"{chr(int(a, 16))}-{chr(int(b or a, 16))}" for a, _, b in ends)


def _pattern(letter: str, number: str) -> regex.Pattern:
    other = f"[^{SPACE}\\p{{L}}\\p{{N}}]"
    if letter != r"\p{L}":
        other = f"(?:{other}|[{_later()}])"
    text = PRETOKEN.replace(r"[^\s\p{L}\p{N}]", "OTHER").replace(r"(?!\S)", f"(?![^{SPACE}])")
    text = text.replace(r"\s+", f"[{SPACE}]+").replace(r"\p{L}", letter).replace(r"\p{N}", number)
    return regex.compile(text.replace("OTHER", other), regex.V1)


def byte_alphabet() -> dict[str, int]:
    """Printable stand-in character -> byte, as byte-level files spell bytes."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    table = {chr(b): b for b in plain}
    rest = (b for b in range(256) if b not in set(plain))
    table.update({chr(256 + i): b for i, b in enumerate(rest)})
    return table


def read_file(path: str) -> bytes:
    with open(path, "rb") as f:
        data = f.read(MAX_FILE + 1)
    if len(data) > MAX_FILE:
        raise ValueError(f"{path} is larger than {MAX_FILE} bytes")
    return data


class BpeRules:
    """Merges by pair of ids, bytes of each id, and the special strings."""

    def __init__(self, file_bytes: bytes):
        spec = json.loads(file_bytes)
        model = spec["model"]
        if model["type"] != "BPE" or spec["pre_tokenizer"]["type"] != "ByteLevel" or spec.get("normalizer"):
            raise ValueError("not a byte-level BPE file")
        alphabet = byte_alphabet()
        vocab = model["vocab"]
        self.token_bytes: dict[int, bytes] = {i: bytes(alphabet[c] for c in t) for t, i in vocab.items()}
        self.of_byte = [0] * 256
        for c, b in alphabet.items():
            self.of_byte[b] = vocab[c]
        self.width = 1 + max(vocab.values())
        #: left * width + right -> (rank, merged id)
        self.merges: dict[int, tuple[int, int]] = {}
        for rank, pair in enumerate(model["merges"]):
            a, b = pair.split(" ") if isinstance(pair, str) else pair
            self.merges[vocab[a] * self.width + vocab[b]] = (rank, vocab[a + b])
        #: the same pairs -> rank * width + merged id, so the least is the next merge
        self.ranked = {pair: rank * self.width + new for pair, (rank, new) in self.merges.items()}
        self.no_rank = len(self.merges) * self.width
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", ())}
        for t in spec.get("added_tokens", ()):
            if t["lstrip"] or t["rstrip"] or t["single_word"] or t["normalized"]:
                raise ValueError("added tokens that take their surroundings are not supported")
            self.token_bytes[t["id"]] = t["content"].encode()
        self._plain = _pattern(r"\p{L}", r"\p{N}").findall
        self._exact = _pattern(rf"[\p{{L}}--[{_later()}]]", rf"[\p{{N}}--[{_later()}]]").findall
        self._has_later = re.compile(f"[{_later()}]").search
        longest_first = sorted(self.special, key=len, reverse=True)
        self._special_split = (
            regex.compile("(" + "|".join(map(regex.escape, longest_first)) + ")").split if self.special else None
        )

    def findall(self, text: str) -> list[str]:
        try:
            text.encode("latin-1")  # the quick way to see that no later letter is there
        except UnicodeEncodeError:
            if self._has_later(text):
                return self._exact(text)
        return self._plain(text)

    def pieces(self, text: str) -> list[str]:
        """Pre-tokens in order; a special string is a piece of its own."""
        if self._special_split is None or not any(s in text for s in self.special):
            return self.findall(text)
        out: list[str] = []
        for part in self._special_split(text):
            if part in self.special:
                out.append(part)
            elif part:
                out.extend(self.findall(part))
        return out

    def _linked_merge(self, data: bytes) -> tuple[list[int], list[int], int]:
        """Merge a pre-token; returns symbols, right links and merges done.

        Symbols sit in a doubly linked list over arrays.  A heap holds the
        adjacent pairs that can merge, by rank and then by position; an entry
        whose pair has changed since it was pushed is passed over when popped.
        """
        symbols = [self.of_byte[b] for b in data]
        n, width, merges = len(symbols), self.width, self.merges
        right = list(range(1, n + 1))
        left = list(range(-1, n - 1))
        heap = []
        for i in range(n - 1):
            found = merges.get(symbols[i] * width + symbols[i + 1])
            if found:
                heap.append((found[0], i, found[1]))
        heapq.heapify(heap)
        done = 0
        while heap:
            rank, i, merged = heapq.heappop(heap)
            j = right[i]
            if symbols[i] < 0 or j >= n:
                continue
            found = merges.get(symbols[i] * width + symbols[j])
            if found is None or found[0] != rank:
                continue
            symbols[i], symbols[j] = merged, -1
            k = right[i] = right[j]
            done += 1
            if k < n:
                left[k] = i
                found = merges.get(merged * width + symbols[k])
                if found:
                    heapq.heappush(heap, (found[0], i, found[1]))
            h = left[i]
            if h >= 0:
                found = merges.get(symbols[h] * width + merged)
                if found:
                    heapq.heappush(heap, (found[0], h, found[1]))
        return symbols, right, done

    def merge_short(self, data: bytes) -> tuple[int, ...]:
        """Ids of a short pre-token: scans of a small list cost less than a heap."""
        width, get, none = self.width, self.ranked.get, self.no_rank
        symbols = [self.of_byte[b] for b in data]
        ranks = [get(a * width + b, none) for a, b in zip(symbols, symbols[1:])]
        while ranks:
            best = min(ranks)
            if best == none:
                break
            i = ranks.index(best)
            new = symbols[i] = best % width
            del symbols[i + 1], ranks[i]
            if i < len(ranks):
                ranks[i] = get(new * width + symbols[i + 1], none)
            if i:
                ranks[i - 1] = get(symbols[i - 1] * width + new, none)
        return tuple(symbols)

    def merge_ids(self, data: bytes) -> tuple[int, ...]:
        """Ids of one pre-token's bytes."""
        if len(data) <= SHORT:
            return self.merge_short(data)
        symbols, _, _ = self._linked_merge(data)
        return tuple(s for s in symbols if s >= 0)

    def merge_count(self, data: bytes) -> int:
        """Tokens of one pre-token: its bytes less the merges; no ids are made."""
        return len(data) - self._linked_merge(data)[2]
