"""Exact token ids of a public tokenizer, at the speed of a word cache, and the heap merge that counts tokens."""

from __future__ import annotations

import base64
import heapq
import re
from functools import lru_cache

import numpy as np
import regex

#: The split that byte-level vocabularies of this family use before merging; a fixed value.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Characters whose class (letter, digit, space, other) is the same in every Unicode version and library: ASCII without the
#: separators 1C-1F, and Latin letters without superscripts and fractions.
PLAIN = re.compile("[\\x00-\\x1b\\x20-\\x7e\\xa1-\\xa9\\xab\\xac\\xae-\\xb1\\xb4\\xb6-\\xb8\\xbb\\xbf-\\u024f\\u2010-\\u2027\\u2030-\\u205e]*")
_FAST = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?[^\W\d_]+| ?\d+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+")
_FULL = regex.compile(PATTERN)
END_ID = 2
DEFAULT = "byte_bpe_50k"


def vocabulary(name: str = f"{DEFAULT}.json") -> str:
    from curveknn import _tokenizer_assets

    return _tokenizer_assets.path(name)


def pieces(text: str) -> list[str]:
    return _FAST.findall(text) if PLAIN.fullmatch(text) else _FULL.findall(text)


@lru_cache(2)
def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(word): int(rank) for word, rank in (line.split() for line in f if line.strip())}


def merge_count(word: bytes, ranks: dict[bytes, int]) -> int:
    """Tokens of one piece: its bytes less the merges made, lowest rank first (ties: leftmost), with a heap and a linked list."""
    n = len(word)
    if n < 2 or word in ranks:
        return min(n, 1)
    heap = [(rank, i, 2) for i in range(n - 1) if (rank := ranks.get(word[i : i + 2])) is not None]
    if not heap:
        return n
    heapq.heapify(heap)
    length = [1] * n  # of the symbol that starts at i; 0 once it is merged away
    before = list(range(-1, n - 1))
    count = n
    while heap:
        _, i, span = heapq.heappop(heap)
        own = length[i]
        j = i + own
        if not own or j >= n or own + length[j] != span:
            continue  # a symbol of this pair has changed since
        length[i], length[j] = span, 0
        count -= 1
        k = i + span
        if k < n:
            before[k] = i
            if (rank := ranks.get(word[i : k + length[k]])) is not None:
                heapq.heappush(heap, (rank, i, span + length[k]))
        h = before[i]
        if h >= 0 and (rank := ranks.get(word[h:k])) is not None:
            heapq.heappush(heap, (rank, h, k - h))
    return count


class Counter:
    """Tokens of whole texts; counts of distinct pieces are kept up to a bound, then dropped and learnt anew."""

    def __init__(self, ranks_path: str, special: tuple[str, ...] = ("<|endoftext|>",), keep: int = 600_000):
        self.ranks, self.special, self.keep = load_ranks(ranks_path), special, keep
        self.known: dict[str, int] = {}
        self.cut = re.compile("|".join(map(re.escape, special))) if special else None

    def count(self, text: str) -> int:
        if self.cut and any(s in text for s in self.special):
            parts = self.cut.split(text)
            return sum(map(self._plain, parts)) + len(parts) - 1
        return self._plain(text)

    def _plain(self, text: str) -> int:
        found, known = pieces(text), self.known
        try:
            return sum(map(known.__getitem__, found))
        except KeyError:
            ranks = self.ranks
            if len(known) > self.keep:
                known.clear()
            for p in set(found):
                if p not in known:
                    known[p] = merge_count(p.encode("utf-8", "surrogatepass"), ranks)
            return sum(map(known.__getitem__, found))


class Encoder:
    """Ids as the tokenizers library gives them, without added special tokens.

    Texts of plain characters (the rule, above) without special strings go through the same vocabulary's rank table, which is
    faster; all others go through the library itself.  Tests hold the two against each other.
    """

    def __init__(self, json_path: str, ranks_path: str | None):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(json_path)
        self.whole.no_truncation()
        self.whole.no_padding()
        self.special = tuple(t.content for t in self.whole.get_added_tokens_decoder().values())
        self.fast = None
        if ranks_path:
            import tiktoken

            self.fast = tiktoken.Encoding("ranks", pat_str=PATTERN, mergeable_ranks=load_ranks(ranks_path), special_tokens={})

    def ids(self, text: str) -> np.ndarray:
        if self.fast and PLAIN.fullmatch(text) and not any(s in text for s in self.special):
            return np.asarray(self.fast.encode_to_numpy(text, disallowed_special=()), np.uint32)
        return np.asarray(self.whole.encode(text, add_special_tokens=False).ids, np.uint32)

    def with_end(self, text: str, end: int = END_ID) -> np.ndarray:
        return np.append(self.ids(text), np.uint32(end))


@lru_cache(2)
def encoder(name: str = DEFAULT) -> Encoder:
    return Encoder(vocabulary(f"{name}.json"), vocabulary(f"{name}.tiktoken"))


@lru_cache(2)
def counter(name: str = DEFAULT) -> Counter:
    return Counter(vocabulary(f"{name}.tiktoken"))
