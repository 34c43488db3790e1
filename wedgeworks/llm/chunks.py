"""Splits of a text at which byte-level BPE can be cut without changing its ids.

A single space after a character that is no white space always begins a new pre-token, so what lies between two
such spaces is encoded alike wherever it stands.  Words repeat, so ids are kept by chunk in a memo of bounded size.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable

CUT = re.compile(r"(?<=\S) ")


class Memo:
    """Ids of chunks as little-endian unsigned 32-bit bytes.  ``encode`` gets chunks with their spaces."""

    def __init__(self, encode: Callable[[list[str]], list[bytes]], most: int = 600_000):
        self.encode, self.most = encode, most
        self.inner: dict[str, bytes] = {}
        self.first: dict[str, bytes] = {}

    def all_ids(self, texts: Iterable[str]) -> list[bytes]:
        """Ids of each text; chunks that are not known are encoded in one call."""
        split = [text.split(" ") for text in texts]
        inner: set[str] = set()
        first: set[str] = set()
        for parts in split:
            first.add(parts[0])
            inner.update(parts[1:])
        if bad := {p for p in inner | first if not p or p[-1].isspace()}:  # no cut after these
            split = [parts if bad.isdisjoint(parts) else CUT.split(" ".join(parts)) for parts in split]
            first = {parts[0] for parts in split}
            inner = set().union(*(parts[1:] for parts in split))
        if len(self.inner) + len(inner) > self.most:
            self.inner.clear()
        if len(self.first) + len(first) > self.most:
            self.first.clear()
        a = [p for p in inner if p not in self.inner]
        b = [p for p in first if p not in self.first]
        found = self.encode([" " + p for p in a] + b)
        self.inner.update(zip(a, found))
        self.first.update(zip(b, found[len(a) :]))
        get = self.inner.__getitem__
        return [self.first[parts[0]] + b"".join(map(get, parts[1:])) for parts in split]


def groups(texts: list[str], size: int = 4_000_000) -> Iterable[list[int]]:
    """Indexes of successive texts, about ``size`` characters together."""
    at, n = [], 0
    for i, text in enumerate(texts):
        at.append(i)
        n += len(text)
        if n >= size:
            yield at
            at, n = [], 0
    if at:
        yield at
