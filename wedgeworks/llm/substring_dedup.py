"""Substring dedup: words in a window of 20 that also starts before are removed, by suffix automata.

Reference texts are sharded by the anchors of passages.py.  The shard of an anchor is read in the order of first
places: each text streams through the suffix automaton of those before it, which gives its matching statistics (the
longest match that ends at each word); where they reach the window, the window has occurred before.  Then the text is
added to the automaton.

Reference shards that each task gets by broadcast would grow with the corpus, and every document would have to pass
every shard.  So shards and the texts that can match them are brought together by a shuffle on the anchor; nothing
is broadcast.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.llm.passages import Kind, covered, keyed, marked
from wedgeworks.llm.sketch import word_spans

WINDOW = 20
GRAM = 5


class SuffixAutomaton:
    """Of several word sequences; states are numbers, 0 the empty match."""

    def __init__(self):
        self.step: list[dict[bytes, int]] = [{}]
        self.link = [-1]
        self.depth = [0]

    def _split(self, at: int, word: bytes, below: int) -> int:
        """A copy of the state ``below`` for matches that end one word after ``at``."""
        copy = len(self.depth)
        self.step.append(self.step[below].copy())
        self.link.append(self.link[below])
        self.depth.append(self.depth[at] + 1)
        self.link[below] = copy
        while at >= 0 and self.step[at].get(word) == below:
            self.step[at][word] = copy
            at = self.link[at]
        return copy

    def add(self, words: list[bytes]) -> None:
        step, link, depth = self.step, self.link, self.depth
        last = 0
        for word in words:
            there = step[last].get(word)
            if there is not None:
                last = there if depth[there] == depth[last] + 1 else self._split(last, word, there)
                continue
            new = len(depth)
            step.append({})
            link.append(0)
            depth.append(depth[last] + 1)
            at = last
            while at >= 0 and word not in step[at]:
                step[at][word] = new
                at = link[at]
            if at >= 0:
                there = step[at][word]
                link[new] = there if depth[there] == depth[at] + 1 else self._split(at, word, there)
            last = new

    def matches(self, words: list[bytes]) -> list[int]:
        """Matching statistics: how many words up to each one, it included, have been seen together."""
        step, link, depth = self.step, self.link, self.depth
        state, size, found = 0, 0, []
        for word in words:
            while state and word not in step[state]:
                state = link[state]
                size = depth[state]
            there = step[state].get(word)
            if there is None:
                size = 0
            else:
                state, size = there, size + 1
            found.append(size)
        return found


def solver(window: int):
    def run(contents: list[bytes], group: np.ndarray, copies: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        stops = np.r_[np.flatnonzero(np.diff(group)) + 1, len(group)].tolist()
        begin = 0
        for end in stops:
            automaton = SuffixAutomaton()
            for i in range(begin, end):
                words = contents[i].split(b" ")
                if i > begin:
                    seen = np.array(automaton.matches(words)[window - 1 :]) >= window
                    if seen.any():
                        yield i, seen
                if i + 1 < end:
                    automaton.add(words)
            begin = end

    return run


def find(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, hot: int | None = None) -> DataFrame:
    kind = Kind(words=True, length=window, gram=gram)
    return marked(docs, kind, True, solver(window), **({"hot": hot} if hot is not None else {}))


def digests(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, hot: int | None = None) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 (of the kept words joined by one space) of every row.

    Null text counts as no words; texts shorter than a window keep all; rows that repeat with their doc_id are one
    document, so none of them is before another; an empty table gives no rows; other columns are ignored.
    """
    names = "doc_id long, n_words long, n_removed long, kept_sha256 string"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc_id, tag, text, marks in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "tag", "text", "marks"))):
                words = text.encode().split()
                mask = covered(len(words), tag, marks, window)
                removed = 0 if mask is None else int(mask.sum())
                if removed:
                    words = [words[i] for i in np.flatnonzero(~mask).tolist()]
                rows.append((doc_id, len(words) + removed, removed, hashlib.sha256(b" ".join(words)).hexdigest()))
            cols = list(zip(*rows)) if rows else [()] * 4
            yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3], pa.string())], [x.split()[0] for x in names.split(", ")])

    return find(keyed(docs), window, gram, hot).select("doc_id", "tag", "text", "marks").mapInArrow(run, names)


def dedup(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """The rows of ``docs`` with all their columns; from ``text``, marked words go with the white space behind them.

    A text of which nothing is removed stays as it is, a null one too.  ``n_removed`` (words) is added.
    """
    others = [c for c in docs.columns if c not in ("doc_id", "text")]
    rows = keyed(docs.withColumn("was_null__", F.col("text").isNull()), [*others, "was_null__"])
    found = find(rows, window, gram)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, counts = [], []
            for tag, text, marks in zip(*(batch.column(c).to_pylist() for c in ("tag", "text", "marks"))):
                n = 0
                if marks:
                    raw = np.frombuffer(text.encode(), np.uint8)
                    begins, _ = word_spans(raw)
                    mask = covered(len(begins), tag, marks, window)
                    if mask is not None:
                        n = int(mask.sum())
                        stays = np.repeat(np.r_[True, ~mask], np.diff(np.r_[0, begins, len(raw)]))
                        text = raw[stays].tobytes().decode().rstrip() if mask[-1] else raw[stays].tobytes().decode()
                texts.append(text)
                counts.append(n)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string()), batch.column("rest"), pa.array(counts, pa.int64())], ["doc_id", "text", "rest", "n_removed"])

    given = found.select("doc_id", "tag", "text", "rest", "marks")
    schema = f"doc_id long, text string, rest {given.schema['rest'].dataType.simpleString()}, n_removed long"
    out = given.mapInArrow(run, schema)
    text = F.when(~F.col("rest.`was_null__`"), F.col("text")).alias("text")
    back = {"doc_id": F.col("doc_id"), "text": text} | {c: F.col(f"rest.`{c}`").alias(c) for c in others}
    return out.select(*(back[c] for c in docs.columns), "n_removed")
