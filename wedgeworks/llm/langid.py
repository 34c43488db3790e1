"""Language ID by segmentation-marginalised unigrams.

The pieces are those of a public vocabulary file that is never changed.  Each language has a probability for every
piece; the probability of a word is the sum over all ways to cut it into pieces of the product of their
probabilities, which a forward pass over the word's positions computes.  Training is EM: the forward and backward
sums give each piece its expected count.  A text's score in a language is the sum over its words.

Words repeat, so scores are computed once for each new white-space part and kept in a memo of bounded size; all new
words of a part of the input go through the forward pass together, position by position, in NumPy.

The classifier is fitted on a bounded sample of labelled rows: the ``TRAIN_DOCS`` rows whose hashed doc_id is
smallest.  Prediction reads every row and every whole text.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import chain

import ahocorasick
import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
import sentencepiece
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

#: Labelled rows that the classifier is fitted on, at most; the rest of the labels is not read.
TRAIN_DOCS = 1_000
ROUNDS = 4
#: Added to each expected count; also what a character outside the vocabulary gets.
SMOOTH = 0.05
#: White-space parts whose scores a worker keeps, words that go through the forward pass together, and bytes of a group of texts.
KEPT, TOGETHER, GROUP = 450_000, 4_000, 500_000
#: Longer words take the pass in logarithms, one by one; in training they are cut into words of so many letters.
LONG_WORD = 40
BEGIN = "▁"
WORD = regex.compile(r"\p{L}+")
UNDECIDED = "und"


def vocabulary(path: str) -> dict[str, int]:
    """Lower-case letter pieces of a sentencepiece file, with or without the mark of a word's beginning; 0 is unknown."""
    model = sentencepiece.SentencePieceProcessor(model_file=path)
    found: dict[str, int] = {}
    for i in range(model.get_piece_size()):
        piece = model.id_to_piece(i)
        letters = piece.removeprefix(BEGIN)
        if piece == BEGIN or letters.isalpha() and letters == letters.lower():
            found[piece] = len(found) + 1
    return found


@dataclass
class Arcs:
    """Every piece that fits somewhere in a row of words.  Nodes are places between characters; each word has its own."""

    first: np.ndarray  # node where each word begins
    last: np.ndarray
    word: np.ndarray  # of each arc
    begin: np.ndarray  # nodes
    end: np.ndarray
    piece: np.ndarray


class Matcher:
    """Finds all pieces in all places in one pass; a single character that is no piece fits as unknown."""

    def __init__(self, pieces: dict[str, int]):
        self.automaton = ahocorasick.Automaton()
        self.sizes = np.ones(len(pieces) + 1, np.int64)
        for piece, i in pieces.items():
            self.automaton.add_word(piece, i)
            self.sizes[i] = len(piece)
        self.automaton.make_automaton()

    def arcs(self, words: list[str]) -> Arcs:
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        last = np.cumsum(lengths + 1) - 1
        first = last - lengths
        row = "\n".join(words) + "\n"
        found = np.fromiter(chain.from_iterable(self.automaton.iter(row)), np.int64).reshape(-1, 2)
        end, piece = found[:, 0] + 1, found[:, 1]
        begin = end - self.sizes[piece]
        alone = np.ones(len(row), bool)
        alone[last] = False
        alone[begin[end - begin == 1]] = False
        unknown = np.flatnonzero(alone)
        begin, end = np.r_[begin, unknown], np.r_[end, unknown + 1]
        piece = np.r_[piece, np.zeros(len(unknown), np.int64)]
        return Arcs(first, last, np.searchsorted(first, begin, side="right") - 1, begin, end, piece)


def path_sums(arcs: Arcs, p: np.ndarray, back: bool = False) -> np.ndarray:
    """Sums over all ways to cut from a word's begin to each node, or from there to its end; a column for each language."""
    origin, goal, edge = (arcs.begin, arcs.end, arcs.first) if not back else (arcs.end, arcs.begin, arcs.last)
    steps = np.abs(goal - edge[arcs.word])  # all arcs into nodes so many places from the edge are taken together
    order = np.lexsort((goal, steps))
    origin, goal, piece, steps = origin[order], goal[order], arcs.piece[order], steps[order]
    heads = np.flatnonzero(np.r_[True, goal[1:] != goal[:-1]]) if len(goal) else np.zeros(0, np.int64)
    bounds = np.searchsorted(steps, np.arange(1, int(steps.max(initial=0)) + 2))
    sums = np.zeros((int(arcs.last.max(initial=0)) + 1, p.shape[1]))
    sums[edge] = 1
    at = np.searchsorted(heads, bounds)
    for lo, hi, a, b in zip(bounds, bounds[1:], at, at[1:]):
        if lo < hi:
            sums[goal[heads[a:b]]] = np.add.reduceat(sums[origin[lo:hi]] * p[piece[lo:hi]], heads[a:b] - lo)
    return sums


def log_forward(text: str, pieces: dict[str, int], log_p: np.ndarray) -> np.ndarray:
    """Logarithm of a word's sum, for all languages, safe at any length."""
    sums = np.full((len(text) + 1, log_p.shape[0]), -np.inf)
    sums[0], longest = 0, max(map(len, pieces), default=1)
    for j in range(1, len(text) + 1):
        for i in range(max(0, j - longest), j):
            p = pieces.get(text[i:j], 0 if i == j - 1 else None)
            if p is not None:
                sums[j] = np.logaddexp(sums[j], sums[i] + log_p[:, p])
    return sums[-1]


def fit_pieces(arcs: Arcs, counts: np.ndarray, size: int, rounds: int = ROUNDS) -> np.ndarray:
    """EM for one language: probability of each piece."""
    p = np.full((size, 1), 1.0 / size)
    for _ in range(rounds):
        ahead, behind = path_sums(arcs, p)[:, 0], path_sums(arcs, p, back=True)[:, 0]
        whole = np.maximum(behind[arcs.first], 1e-300)
        expected = ahead[arcs.begin] * p[arcs.piece, 0] * behind[arcs.end] / whole[arcs.word] * counts[arcs.word]
        p = (np.bincount(arcs.piece, expected, size) + SMOOTH)[:, None]
        p /= p.sum()
    return p[:, 0]


@dataclass
class Model:
    langs: list[str]
    pieces: dict[str, int]
    log_p: np.ndarray  # a row for each language
    log_prior: np.ndarray
    most: int = KEPT
    memo: dict[str, int] = field(default_factory=dict)
    known: np.ndarray | None = None
    matcher: Matcher | None = None
    p: np.ndarray | None = None  # a column for each language

    def __getstate__(self):
        return self.__dict__ | {"memo": {}, "known": None, "matcher": None, "p": None}

    def word_scores(self, words: list[str]) -> np.ndarray:
        """Log probability of each word, a column for each language."""
        found = np.zeros((len(words), len(self.langs)))
        short = [i for i, w in enumerate(words) if len(w) <= LONG_WORD]
        some = [BEGIN + words[i] for i in short]
        if some:
            if self.matcher is None:
                self.matcher, self.p = Matcher(self.pieces), np.exp(self.log_p).T.copy()
            arcs = self.matcher.arcs(some)
            with np.errstate(divide="ignore"):
                found[short] = np.log(path_sums(arcs, self.p)[arcs.last])
        for i, w in enumerate(words):
            if len(w) > LONG_WORD or not np.isfinite(found[i]).all():  # also sums that are too small for a float
                found[i] = log_forward(BEGIN + w, self.pieces, self.log_p)
        return found

    def learn(self, parts: set[str]) -> None:
        """Scores of white-space parts; the last column counts the letter runs in a part."""
        if len(self.memo) + len(parts) > self.most or self.known is None:
            self.memo, self.known = {}, np.zeros((0, len(self.langs) + 1))
        new = [p for p in parts if p not in self.memo]
        runs = [WORD.findall(p.lower()) for p in new]
        words = list({w for r in runs for w in r})
        at = {w: i for i, w in enumerate(words)}
        scores = np.concatenate([self.word_scores(words[i : i + TOGETHER]) for i in range(0, len(words), TOGETHER)]) if words else np.zeros((0, len(self.langs)))
        own = np.zeros((len(new), len(self.langs) + 1))
        flat = np.array([at[w] for r in runs for w in r], np.int64)
        owner = np.repeat(np.arange(len(new)), [len(r) for r in runs])
        for k in range(len(self.langs)):
            own[:, k] = np.bincount(owner, scores[flat, k], len(new))
        own[:, -1] = np.bincount(owner, minlength=len(new))
        start = len(self.known)
        self.known = np.concatenate((self.known, own))
        self.memo.update(zip(new, range(start, start + len(new))))

    def predict(self, texts: list[str]) -> tuple[list[str], list[float]]:
        split = [t.split() for t in texts]
        self.learn(set().union(*split))
        get = self.memo.__getitem__
        langs, scores = [], []
        for parts in split:
            total = self.known[np.fromiter(map(get, parts), np.int64, len(parts))].sum(0)
            if not total[-1] or not self.langs:
                langs.append(UNDECIDED)
                scores.append(0.0)
                continue
            logs = total[:-1] + self.log_prior
            best = int(logs.argmax())
            langs.append(self.langs[best])
            scores.append(float(1 / np.exp(logs - logs[best]).sum()))
        return langs, scores


def fit(labelled: DataFrame, path: str, train_docs: int = TRAIN_DOCS) -> Model:
    """Fit on at most ``train_docs`` rows of (doc_id, text, lang) that have a lang and a text."""
    rows = labelled.where("lang is not null and text is not null")
    keyed = rows.select("lang", "text", F.xxhash64("doc_id", "text", "lang").alias("row"), F.xxhash64("doc_id").alias("order"), "doc_id")
    chosen = keyed.select("order", "doc_id", "row").distinct().orderBy("order", "doc_id", "row").limit(train_docs)
    sample = keyed.join(F.broadcast(chosen.select("row")), "row", "left_semi").dropDuplicates(["row"])
    words = sample.select("lang", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(rf"\p{{L}}{{1,{LONG_WORD}}}"), F.lit(0))).alias("word"))
    counts = words.groupBy("lang", "word").count().orderBy("lang", "word").toPandas()
    pieces = vocabulary(path)
    langs = sorted(counts.lang.unique())
    matcher = Matcher(pieces)
    tables = [fit_pieces(matcher.arcs([BEGIN + w for w in g.word]), g["count"].to_numpy(float), len(pieces) + 1) for _, g in counts.groupby("lang")]
    totals = counts.groupby("lang")["count"].sum().to_numpy(float)
    return Model(langs, pieces, np.log(np.array(tables).reshape(len(langs), len(pieces) + 1)), np.log(totals / max(1.0, totals.sum())))


def held_out(doc_id: Column) -> Column:
    """Rows whose labels are never learned from."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 4 == 2, F.lit(False))


def pieces_of(batch: pa.RecordBatch, at: int, size: int = GROUP) -> Iterator[tuple[pa.RecordBatch, list[str]]]:
    """Successive slices of a batch whose texts have about ``size`` bytes together, with their texts; no more texts are Python's at a time."""
    ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(at)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
    start = 0
    while start < len(batch):
        reached = (ends[start - 1] if start else 0) + size
        end = min(len(batch), int(np.searchsorted(ends, reached)) + 1)
        part = batch.slice(start, end - start)
        yield part, [t or "" for t in part.column(at).to_pylist()]
        start = end


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, lang_pred, score of every row, from its text alone.

    ``und`` with score 0 where text is null or has no letter.  Rows are independent: repeated rows get the same
    result, an empty table gives none; other columns are ignored.  The score is the posterior of the language.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in batches:
            for part, texts in pieces_of(batch, 1):
                langs, scores = own.predict(texts)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, lang_pred string, score double")


def annotate(docs: DataFrame, model: Model, lang: str = "lang_pred", score: str = "score") -> DataFrame:
    """All columns of ``docs`` with two more; rows and null texts as in predict()."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in batches:
            for part, texts in pieces_of(batch, at):
                langs, scores = own.predict(texts)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(langs, pa.string()), pa.array(scores, pa.float64())], [*part.schema.names, lang, score])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(lang, StringType()), StructField(score, DoubleType())]))


def identify(docs: DataFrame, path: str) -> DataFrame:
    """Learn from the rows that are not held out, predict all: doc_id, held_out, lang_pred, score."""
    model = fit(docs.where(~held_out(F.col("doc_id"))), path)
    return predict(docs, model).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
