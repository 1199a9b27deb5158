"""Operator 3: benchmark decontamination by seeds and local alignment.

Words are stretches between white space without their punctuation, in lower case.  Every word 3-gram of a test item is
a seed: how often it occurs says nothing of its use, as the 3-grams that an edited copy keeps are more frequent than
those it broke wherever the item also occurs intact.  A document position that holds a seed opens a window as long as
the item to either side, and Smith-Waterman alignment of words scores the window, so that copies with words changed,
added or left out are found.  The score is a share of the item's score against itself.  What a passage leaves of its
window is aligned again, and windows that cannot score enough by their known words are not aligned at all.

The test items are the query set: they are taken in blocks of at most ``BLOCK_WORDS`` words, which bounds what is
shipped to the tasks whatever the number of items; documents are only mapped, never shuffled.

Defined cases: null or empty texts and items match nothing; an item shorter than a seed has its whole word sequence as
its seed; repeated documents or items are each reported; empty tables give no rows; other columns are kept or ignored.
"""

from __future__ import annotations

import re
import string
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.llm.storage import frugal
from uncertain_patterns.llm.stretches import numbered, slices

SEED_WORDS = 3
BLOCK_WORDS = 1_000_000
MATCH, MISMATCH, GAP = 2, 1, 1
THRESHOLD = 0.5
_punctuation = re.compile(r"[\W_]+")
_stretch = re.compile(r"\S+")


def plain_word(stretch: str) -> str:
    bare = stretch.lower().strip(string.punctuation)
    return bare if bare.isalnum() else _punctuation.sub("", bare)


def align(item: np.ndarray, window: np.ndarray) -> tuple[int, int, int]:
    """Best local alignment of two word sequences: score, and [start, end) in the window.

    A row at a time: gaps along the row are a running maximum.  Starts are carried beside the scores.
    """
    n = len(window)
    places, zero = np.arange(n + 1), np.zeros(1, np.int64)
    slope, score, start = GAP * places, np.zeros(n + 1, np.int64), places
    best = (0, 0, 0)
    for word in item:
        diagonal = np.concatenate((zero, score[:-1] + np.where(window == word, MATCH, -MISMATCH)))
        up = score - GAP
        new = np.maximum(np.maximum(diagonal, up), 0)
        begin = np.where(new == 0, places, np.where(new == diagonal, np.concatenate((zero, start[:-1])), start))
        lifted = np.maximum.accumulate(new + slope)
        source = np.maximum.accumulate(np.where(new + slope == lifted, places, 0))
        row = lifted - slope
        start = np.where(row > new, begin[source], begin)
        score = row
        j = int(score.argmax())
        if score[j] > best[0]:
            best = (int(score[j]), int(start[j]), j)
    return best


def most(item: np.ndarray, window: np.ndarray) -> int:
    """A bound on the alignment's score: each word of a passage adds MATCH if the item has it, and else costs one."""
    sums = np.cumsum(np.r_[0, np.where(np.isin(window, item), MATCH, -min(MISMATCH, GAP))])
    return int((sums - np.minimum.accumulate(sums)).max())


class Seeds:
    """A block of test items: their words, and the places of their 3-grams in sorted arrays."""

    def __init__(self, items: list[tuple[int, str | None]]):
        self.ids = [i for i, _ in items]
        texts = [[w for s in (text or "").split() if (w := plain_word(s))] for _, text in items]
        self.words = {w: k for k, w in enumerate(sorted({w for t in texts for w in t}))}
        self.base = len(self.words) + 1
        self.items = [np.array([self.words[w] for w in t], np.int64) for t in texts]
        keys, owner, place = [], [], []
        for k, item in enumerate(self.items):
            got = self.gram_keys(item) if len(item) >= SEED_WORDS else np.array([self.short_key(item)] if len(item) else [], np.int64)
            keys.append(got)
            owner.append(np.full(len(got), k))
            place.append(np.arange(len(got)))
        keys, owner, place = (np.concatenate(x) if x else np.array([], np.int64) for x in (keys, owner, place))
        order = np.argsort(keys, kind="stable")
        self.key, self.owner, self.place = keys[order].astype(np.int64), owner[order], place[order]
        self.unique, self.first = np.unique(self.key, return_index=True)
        self.bounds = np.r_[self.first, len(self.key)]
        self.short = sorted({len(i) for i in self.items if 0 < len(i) < SEED_WORDS})

    def short_key(self, item: np.ndarray) -> int:
        """Keys of shorter sequences are negative, so that they meet no 3-gram's."""
        return -1 - int(reduce(lambda a, w: a * self.base + int(w) + 1, item, 0))

    def gram_keys(self, ids: np.ndarray) -> np.ndarray:
        """Key of the 3-gram at each place, below zero none is (a word that no item has)."""
        a, b, c = ids[:-2], ids[1:-1], ids[2:]
        return np.where((a >= 0) & (b >= 0) & (c >= 0), (a * self.base + b) * self.base + c, np.int64(-(2**62)))

    def find(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places in a document and the seeds (numbers of ``unique``) there."""
        if not len(self.unique):
            return np.array([], np.int64), np.array([], np.int64)
        keys = self.gram_keys(ids) if len(ids) >= SEED_WORDS else np.array([], np.int64)
        places = np.flatnonzero(keys >= 0)
        found = [(places, keys[places])]
        for n in self.short:  # sequences of one or two words, everywhere
            if len(ids) >= n:
                windows = np.lib.stride_tricks.sliding_window_view(ids, n)
                known = np.flatnonzero((windows >= 0).all(1))
                found.append((known, -1 - reduce(lambda a, w: a * self.base + w + 1, windows[known].T, np.zeros(len(known), np.int64))))
        places, keys = (np.concatenate(x) for x in zip(*found))
        at = np.minimum(np.searchsorted(self.unique, keys), len(self.unique) - 1)
        hit = self.unique[at] == keys
        return places[hit], at[hit]

    def all_leaks(self, ids: np.ndarray, starts: np.ndarray, threshold: float) -> Iterator[tuple[int, list[tuple]]]:
        """(number, leaks) of each text that holds a seed; texts after each other as ``Reader.read`` gives them."""
        places, seeds = self.find(ids)
        order = np.argsort(places, kind="stable")
        places, seeds = places[order], seeds[order]
        owner = np.searchsorted(starts, places, "right") - 1
        for i in np.unique(owner).tolist():
            lo, hi = np.searchsorted(owner, [i, i + 1])
            start, end = starts[i], starts[i + 1] - 1
            yield i, self.leaks(ids[start:end], places[lo:hi] - start, seeds[lo:hi], threshold)

    def leaks(self, ids: np.ndarray, places: np.ndarray, seeds: np.ndarray, threshold: float) -> list[tuple[int, float, int, int, int]]:
        """(item's number, score, first and last word, seeds hit) of each passage that aligns well enough."""
        sizes = self.bounds[seeds + 1] - self.bounds[seeds]
        entry = np.repeat(self.bounds[seeds], sizes) + (np.arange(sizes.sum()) - np.repeat(np.cumsum(sizes) - sizes, sizes))
        owner, place = self.owner[entry], np.repeat(places, sizes)
        order = np.lexsort((place, owner))
        owner, place, out = owner[order], place[order], []
        reach = np.array([len(i) for i in self.items])[owner]
        new = np.r_[True, (owner[1:] != owner[:-1]) | (place[1:] - place[:-1] > 2 * reach[1:])]
        starts = np.flatnonzero(new)
        for lo, hi in zip(starts, np.r_[starts[1:], len(place)]):
            k, item = int(owner[lo]), self.items[owner[lo]]
            low, high = max(0, int(place[lo]) - len(item)), int(place[hi - 1]) + len(item) + SEED_WORDS
            need, open_windows = threshold * MATCH * len(item), [(low, high)]
            while open_windows:
                low, high = open_windows.pop()
                first, last = lo + np.searchsorted(place[lo:hi], [low, high])
                if first == last or most(item, ids[low:high]) < need:
                    continue
                score, start, end = align(item, ids[low:high])
                if score >= need:
                    held = np.searchsorted(place[lo:hi], [low + start, low + end])
                    out.append((k, score / (MATCH * len(item)), low + start, low + end, int(held[1] - held[0])))
                    open_windows += [(low + end, high), (low, low + start)]
        return out


class Reader:
    """Documents as numbers of a block's words, -1 for all others."""

    def __init__(self, words: dict[str, int]):
        self.words = words | {"": -2}

    def read(self, texts: list[str] | pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The words of all texts after each other, a gap after each that no seed spans, and where each text starts."""
        stretches, which, offsets = numbered(texts)
        get = self.words.get
        numbers = np.fromiter((get(plain_word(s), -1) for s in stretches), np.int64, len(stretches))
        ids = np.full(len(which) + len(texts), -1)
        ids[np.arange(len(which)) + np.repeat(np.arange(len(texts)), np.diff(offsets))] = numbers[which]
        starts = offsets + np.arange(len(offsets))
        none = ids == -2
        if none.any():
            starts = starts - np.r_[0, np.cumsum(none)][starts]
            ids = ids[~none]
        return ids, starts


def blocks(benchmark: DataFrame, id_col: str, text_col: str) -> Iterator[Seeds]:
    held, size = [], 0
    for row in benchmark.select(id_col, F.col(text_col).cast("string")).orderBy(id_col).toLocalIterator():
        held.append((row[0], row[1]))
        size += len((row[1] or "").split())
        if size >= BLOCK_WORDS:
            yield Seeds(held)
            held, size = [], 0
    if held:
        yield Seeds(held)


LEAKS = "doc_id bigint, item_id bigint, score double, n_seeds bigint, start bigint, end bigint"


def find_leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id") -> DataFrame:
    """A row for each passage of a document that aligns with a test item: score, seeds met, [start, end) in characters."""

    def finder(shipped) -> Callable:
        def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            seeds = shipped.value
            reader = Reader(seeds.words)
            for batch in batches:
                rows = []
                for part in slices(batch, 1):
                    for i, leaks in seeds.all_leaks(*reader.read(part.column(1)), threshold):
                        if leaks:
                            doc_id, text = part.column(0)[i].as_py(), part.column(1)[i].as_py()
                            spans = [m.span() for m in _stretch.finditer(text) if plain_word(m[0])]
                            rows += [(doc_id, seeds.ids[k], score, n, spans[a][0], spans[b - 1][1]) for k, score, a, b, n in leaks]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows)], names=["doc_id", "item_id", "score", "n_seeds", "start", "end"])

        return find

    spark = docs.sparkSession
    chosen = docs.select(F.col(id_col).cast("bigint"), F.col(text_col).cast("string"))
    found = [chosen.mapInArrow(frugal(finder(spark.sparkContext.broadcast(s))), LEAKS) for s in blocks(benchmark, item_col, text_col)]
    return reduce(DataFrame.unionByName, found) if found else spark.createDataFrame([], LEAKS)


def drop_leaking(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, text_col: str = "text", item_col: str = "item_id") -> DataFrame:
    """``docs`` without the documents that hold a test item; all their columns, no shuffle."""
    at = docs.columns.index(text_col)

    def keeper(shipped) -> Callable:
        def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            seeds = shipped.value
            reader = Reader(seeds.words)
            for batch in batches:
                for part in slices(batch, at):
                    clean = np.ones(part.num_rows, bool)
                    for i, leaks in seeds.all_leaks(*reader.read(part.column(at)), threshold):
                        clean[i] = not leaks
                    yield part.filter(pa.array(clean))

        return keep

    out = docs
    for seeds in blocks(benchmark, item_col, text_col):
        out = out.mapInArrow(frugal(keeper(docs.sparkSession.sparkContext.broadcast(seeds))), docs.schema)
    return out
