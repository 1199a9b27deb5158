"""Operator 1: token counts by rank-synchronous merging.

Texts are cut into pre-tokens; those not met before are laid out as one ragged array of byte symbols.  In each
round every sequence finds its lowest-ranked adjacent pair and merges all its occurrences, all sequences at once;
sequences without a known pair leave the array.  What survives of a sequence is its token count.  A round costs the
length of the whole array; of a very long sequence, a round visits only the occurrences of its lowest pair, kept by rank.

Defined cases: null or empty text gives 0 bytes and 0 tokens; repeated rows give repeated rows; other columns are
not read.  An added token inside a text counts as one token, as the tokenizers library does by default.
"""

from __future__ import annotations

import functools
import heapq
import json
import os
from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.llm.remembered import Remembered
from uncertain_patterns.llm.storage import frugal

#: Fixed value: the pre-token pattern of byte-level BPE; white space is Unicode White_Space.
PRE_TOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
#: Pre-tokens of more bytes are merged one at a time, with the occurrences of each pair at hand.
LONG_SEQUENCE = 4096
CACHE_ENTRIES = 250_000
#: White space beside a space that no word follows: there the runs matter, and the whole text is matched.
SPACE_RUN = regex.compile(r"\s (?:\s|$)|[\x1c-\x1f]")
#: Pre-tokens held at once of one text, so that a text of any length needs bounded memory.
WINDOW = 200_000
NO_RANK = np.int64(2**62)
SLOTS = 2**19
MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


def slots(keys: np.ndarray, multiplier: np.uint64) -> np.ndarray:
    return (keys * multiplier) >> np.uint64(45)


def byte_alphabet() -> list[str]:
    """The character that stands for each byte: itself if printable Latin-1, else the next from U+0100 on."""
    printable = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b if b in printable else next(spare)) for b in range(256)]


class MergeTable:
    """Vocabulary and merges of a byte-level BPE file, as sorted arrays."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab, merges = spec["model"]["vocab"], spec["model"]["merges"]
        merges = [m.split(" ") if isinstance(m, str) else m for m in merges]
        self.size = max(vocab.values()) + 1
        self.symbol = np.array([vocab[c] for c in byte_alphabet()], dtype=np.int64)
        left = np.array([vocab[a] for a, _ in merges], dtype=np.int64)
        right = np.array([vocab[b] for _, b in merges], dtype=np.int64)
        keys, order = np.unique(left * self.size + right, return_index=True)
        self.keys, self.ranks = keys, order.astype(np.int64)
        self.merged = np.array([vocab[merges[i][0] + merges[i][1]] for i in order], dtype=np.int64)
        if any(t.get(flag) for t in spec.get("added_tokens", []) for flag in ("lstrip", "rstrip", "single_word")):
            raise ValueError("added tokens that take white space or whole words are not supported")
        added = sorted((t["content"] for t in spec.get("added_tokens", [])), key=len, reverse=True)
        self.added_start = os.path.commonprefix(added)
        self.build_lookup()
        self.added = regex.compile("|".join(map(regex.escape, added))) if added else None
        self.pattern = regex.compile(PRE_TOKEN)
        self.counts, self.units = Remembered(CACHE_ENTRIES), Remembered(CACHE_ENTRIES)

    def build_lookup(self) -> None:
        """Two tables of SLOTS entries; keys whose slot in the first is taken are in the second, at a multiplier without clashes."""
        keys = self.keys.view(np.uint64)
        self.first = np.full(SLOTS, -1, np.int32)
        slot = slots(keys, MULTIPLIER)
        self.first[slot[::-1]] = np.arange(len(keys) - 1, -1, -1, dtype=np.int32)
        rest = np.flatnonzero(self.first[slot] != np.arange(len(keys)))
        self.second_multiplier = next(m for k in range(1, 10_000) if len(np.unique(slots(keys[rest], m := np.uint64((int(MULTIPLIER) * (2 * k + 1)) % 2**64)))) == len(rest))
        self.second = np.full(SLOTS, -1, np.int32)
        self.second[slots(keys[rest], self.second_multiplier)] = rest
        self.padded = [np.r_[x, y] for x, y in ((self.keys, -1), (self.ranks, NO_RANK), (self.merged, 0))]  # what -1 finds

    def find(self, pair_keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank (NO_RANK if none) and merged symbol of each pair key."""
        keys, ranks, merged = self.padded
        at = self.first[slots(pair_keys.view(np.uint64), MULTIPLIER)]
        miss = np.flatnonzero(keys[at] != pair_keys)
        again = self.second[slots(pair_keys[miss].view(np.uint64), self.second_multiplier)]
        at[miss] = np.where(keys[again] == pair_keys[miss], again, -1)
        return ranks[at], merged[at]

    def count_sequences(self, words: list[bytes]) -> np.ndarray:
        """Surviving symbols of each byte sequence."""
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        counts = lengths.copy()
        for i in np.flatnonzero(lengths > LONG_SEQUENCE):
            counts[i] = self.count_long(words[i])
        active = np.flatnonzero((lengths > 1) & (lengths <= LONG_SEQUENCE))
        if not len(active):
            return counts
        symbols = self.symbol[np.frombuffer(b"".join(words[i] for i in active), np.uint8)]
        owner = np.repeat(np.arange(len(active)), lengths[active])
        while len(symbols):
            keys = symbols * self.size
            keys[:-1] += symbols[1:]
            rank, merged = self.find(keys)
            rank[:-1][owner[:-1] != owner[1:]] = NO_RANK
            rank[-1] = NO_RANK
            starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
            sizes = np.diff(np.r_[starts, len(owner)])
            lowest = np.minimum.reduceat(rank, starts)
            counts[active[owner[starts]]] = sizes
            hit = (rank == np.repeat(lowest, sizes)) & (rank != NO_RANK)
            # of overlapping occurrences (x x x) every second one merges, from the left
            at = np.flatnonzero(hit)
            if len(at):
                first = np.r_[True, at[1:] != at[:-1] + 1]
                run_start = np.maximum.accumulate(np.where(first, np.arange(len(at)), 0))
                at = at[(np.arange(len(at)) - run_start) % 2 == 0]
            symbols[at] = merged[at]
            keep = np.repeat(lowest != NO_RANK, sizes)
            keep[at + 1] = False
            symbols, owner = symbols[keep], owner[keep]
        return counts

    def count_long(self, word: bytes) -> int:
        """One very long sequence: in each round all occurrences of its lowest-ranked pair merge at once; only they and
        their neighbours are visited."""
        ids = self.symbol[np.frombuffer(word, np.uint8)]
        n = len(ids)
        after, before = np.r_[np.arange(1, n), -1], np.arange(-1, n - 1)
        places: dict[int, list[np.ndarray]] = {}
        ranks: list[int] = []
        left = n

        def note(at: np.ndarray) -> None:
            """Keep the places ``at`` under the ranks of the pairs that start there."""
            rank, _ = self.find(ids[at] * self.size + ids[after[at]])
            known = np.flatnonzero(rank != NO_RANK)
            order = known[np.argsort(rank[known], kind="stable")]
            starts = np.flatnonzero(np.r_[True, rank[order[1:]] != rank[order[:-1]]]) if len(order) else []
            for lo, hi in zip(starts, [*starts[1:], len(order)]):
                r = int(rank[order[lo]])
                if r not in places:
                    places[r] = []
                    heapq.heappush(ranks, r)
                places[r].append(at[order[lo:hi]])

        note(np.arange(n - 1))
        while ranks:
            r = heapq.heappop(ranks)
            at = np.unique(np.concatenate(places.pop(r)))
            at = at[(ids[at] >= 0) & (after[at] >= 0)]
            rank, merged = self.find(ids[at] * self.size + ids[after[at]])
            at, merged = at[rank == r], merged[rank == r]
            if not len(at):
                continue
            # of overlapping occurrences (x x x) every second one merges, from the left
            first = np.r_[True, after[at[:-1]] != at[1:]]
            run_start = np.maximum.accumulate(np.where(first, np.arange(len(at)), 0))
            taken = (np.arange(len(at)) - run_start) % 2 == 0
            at, merged = at[taken], merged[taken]
            gone = after[at]
            ids[at], ids[gone] = merged, -1
            after[at] = after[gone]
            inner = after[at] >= 0
            before[after[at[inner]]] = at[inner]
            left -= len(at)
            around = np.unique(np.r_[at[inner], before[at[before[at] >= 0]]])
            note(around[after[around] >= 0])
        return left

    def count_pre_tokens(self, words: list[str]) -> int:
        return sum(self.counts.look_up(words, self.count_new))

    def count_new(self, words: list[str]) -> list[int]:
        return self.count_sequences([w.encode() for w in words]).tolist()

    def count_units(self, units: list[str]) -> list[int]:
        """Tokens of units, each a stretch of text that starts where a pre-token must start."""
        cut = [self.pattern.findall(u) for u in units]
        counts = self.counts
        counts.learn(set().union(*cut), self.count_new)
        return [sum(map(counts.young.__getitem__, words)) for words in cut]

    def count_texts(self, texts: list[str]) -> list[int]:
        """Token counts.  A space between two others than white space starts a pre-token, so the stretches between
        such spaces count by themselves; their counts are remembered, as most are met again."""
        totals, held = [0] * len(texts), []
        for i, text in enumerate(texts):
            parts = self.added.split(text) if self.added and self.added_start in text else [text]
            totals[i] += len(parts) - 1
            for part in parts:
                if len(part) > WINDOW * 8 or SPACE_RUN.search(part):
                    it = self.pattern.finditer(part)
                    while words := [m[0] for m in islice(it, WINDOW)]:
                        totals[i] += self.count_pre_tokens(words)
                elif part:
                    head, *units = part.split(" ")
                    held.append((i, head, units))
        self.units.learn(set().union(*(units for _, _, units in held)), lambda new: self.count_units([" " + u for u in new]))
        heads = self.count_units([head for _, head, _ in held])
        for (i, _, units), head in zip(held, heads):
            totals[i] += head + sum(map(self.units.young.__getitem__, units))
        return totals


@functools.lru_cache(maxsize=4)
def merge_table(path: str) -> MergeTable:
    return MergeTable(path)


SLICE = 256


def token_counts(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_bytes, n_tokens) of each row; one map over the rows, no shuffle.

    ``tokenizer``: path of a byte-level BPE file in the tokenizers library's JSON format, at the same place on
    every executor.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = merge_table(tokenizer)
        for batch in batches:
            for lo in range(0, batch.num_rows, SLICE):
                part = batch.slice(lo, SLICE)
                texts = [t or "" for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array([len(t.encode()) for t in texts], pa.int64()), pa.array(table.count_texts(texts), pa.int64())],
                    names=[id_col, "n_bytes", "n_tokens"],
                )

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col)).mapInArrow(frugal(count), f"`{id_col}` {kind}, n_bytes bigint, n_tokens bigint")
