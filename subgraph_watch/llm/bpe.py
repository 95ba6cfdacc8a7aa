"""What the byte-pair operators share: the vocabulary, the pre-token pattern, and merging by heap."""

from __future__ import annotations

import base64
import heapq
from functools import lru_cache

import regex

DEFAULT_TOKENIZER = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: Contractions, then runs of letters, digits or others with at most one space before, then blanks.
PRETOKEN = r"""'(?:s|t|re|ve|m|ll|d)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Distinct pre-tokens whose results a Python worker keeps. A memo only: others are computed again.
MEMO = 400_000


def read_ranks(path: str = DEFAULT_TOKENIZER) -> dict[bytes, int]:
    """Token bytes -> rank, from a file of lines of base64 and a number."""
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}


@lru_cache(maxsize=4)
def pattern(text: str = PRETOKEN) -> regex.Pattern:
    return regex.compile(text)


def merged_symbols(piece: bytes, ranks: dict[bytes, int]) -> list[int] | range:
    """Start offsets of the symbols that are left when no adjacent pair of ``piece`` can merge.

    A heap holds the mergeable adjacent pairs by (rank, place); symbols are a linked list over byte
    offsets. A pair that an earlier merge has changed is skipped when it is popped.
    """
    n = len(piece)
    if n < 2:
        return range(n)
    get = ranks.get
    after = list(range(1, n + 1))  # start of the next symbol; n at the end
    before = list(range(-1, n - 1))
    heap = []
    for i in range(n - 1):
        rank = get(piece[i : i + 2])
        if rank is not None:
            heap.append((rank, i, i + 2))
    heapq.heapify(heap)
    pop, push = heapq.heappop, heapq.heappush
    while heap:
        _, i, end = pop(heap)
        mid = after[i]
        if mid < 0 or mid >= n or after[mid] != end:
            continue
        after[i], after[mid] = end, -1  # ``mid`` is merged into ``i``
        if end < n:
            before[end] = i
            stop = after[end]
            rank = get(piece[i:stop])
            if rank is not None:
                push(heap, (rank, i, stop))
        left = before[i]
        if left >= 0:
            rank = get(piece[left:end])
            if rank is not None:
                push(heap, (rank, left, end))
    out, i = [], 0
    while i < n:
        out.append(i)
        i = after[i]
    return out


class Memo(dict):
    """A dict that computes missing entries, and starts anew when it holds ``limit`` of them."""

    def __init__(self, compute, limit: int = MEMO) -> None:
        super().__init__()
        self.compute, self.limit = compute, limit

    def __missing__(self, key):
        if len(self) >= self.limit:
            self.clear()
        value = self[key] = self.compute(key)
        return value
