"""Token ids of a lower-casing word BPE, with the tokenizers library asked once for each distinct word.

The library spends most of its time on words that it has met before.  Here texts are normalised and cut into words
as the tokenizer's file says (NFC, white space, lower case, its split pattern), and the ids of a word come from the
library on its first use in a worker and from a bounded cache afterwards.  Tests hold the ids against the library's
own on whole texts.
"""

from __future__ import annotations

import functools
import json
import os
import unicodedata
from array import array
from collections.abc import Iterator

import numpy as np
import regex
from tokenizers import Tokenizer

from uncertain_patterns.llm.remembered import Computed
from uncertain_patterns.llm.stretches import numbered
from uncertain_patterns.llm.token_counts import byte_alphabet

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # one task has one core

CACHE_ENTRIES = 600_000
#: A character outside the blocks where the regex module, Python and the library agree on classes, normal form and case;
#: the library itself encodes the texts that have one.
ODD = regex.compile(r"[^\u0000-\u0377\u0384-\u038A\u038C\u038E-\u03A1\u03A3-\u052F\u2010-\u2027\u2030-\u205E\u20A0-\u20BF\u2190-\u21FF\u3041-\u3096\u30A0-\u30FF\u4E00-\u9FA5\uAC00-\uD7A3\uFF01-\uFF5E]")
#: White space for Python but not for the library.
SEPARATORS = "\x1c\x1d\x1e\x1f"


def normal(text: str) -> str:
    if not text.isascii():
        text = unicodedata.normalize("NFC", text).replace("Σ", "σ")  # each character's lower case by itself
    return text.lower()


class WordEncoder:
    def __init__(self, path: str):
        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        kinds = [n["type"] for n in spec["normalizer"]["normalizers"]]
        split = spec["pre_tokenizer"]["pretokenizers"][0]
        self.own_split = kinds == ["NFC", "Replace", "Lowercase"] and split["type"] == "Split" and split["invert"]
        self.pattern = regex.compile(split["pattern"]["Regex"].replace(r"[^\s", r"[^\p{White_Space}")) if self.own_split else None
        added = sorted(((t["content"], t["id"]) for t in spec["added_tokens"]), key=lambda t: -len(t[0]))
        self.added_start = os.path.commonprefix([t for t, _ in added])
        self.added = {text: array("I", [i]).tobytes() for text, i in added}
        self.find_added = regex.compile("(" + "|".join(regex.escape(t) for t, _ in added) + ")") if added else None
        self.known = Computed(self.encode_stretch, CACHE_ENTRIES)
        self.byte_names = dict(enumerate(byte_alphabet()))

    def encode_word(self, word: str) -> bytes:
        mapped = word if word.isalpha() and word.isascii() else word.encode().decode("latin-1").translate(self.byte_names)
        return array("I", [t.id for t in self.library.model.tokenize(mapped)]).tobytes()

    def encode_stretch(self, stretch: str) -> bytes:
        """Ids of normalised text; no word is cut, as no pattern of the split takes white space.

        A word by itself is split into itself, so words and stretches share one memory.
        """
        if stretch.isalpha():
            return self.encode_word(stretch)
        words = self.pattern.findall(stretch)
        return self.encode_word(words[0]) if len(words) == 1 else b"".join(map(self.known.__getitem__, words))

    def encode(self, texts: list[str], end_id: int | None = None) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers, ``end_id`` after them."""
        end = b"" if end_id is None else array("I", [end_id]).tobytes()
        if not self.own_split:
            return [array("I", e.ids).tobytes() + end for e in self.library.encode_batch(texts, add_special_tokens=False)]
        out, plain, places = [b""] * len(texts), [], []
        for i, text in enumerate(texts):
            if not text.isascii() and ODD.search(text):
                out[i] = self.by_library(text) + end
            elif self.added and self.added_start in text or any(c in text for c in SEPARATORS):
                out[i] = self.by_parts(text) + end
            else:
                plain.append(normal(text))
                places.append(i)
        for i, payload in zip(places, self.by_stretches(plain)):
            out[i] = payload + end
        self.known.trim()
        return out

    def by_stretches(self, texts: list[str]) -> Iterator[bytes]:
        """Ids of normalised texts; each distinct stretch of them all is looked up once."""
        stretches, which, offsets = numbered(texts)
        ids = list(map(self.known.__getitem__, stretches))
        sizes = np.fromiter(map(len, ids), np.int64, len(ids)) // 4
        firsts, n = np.cumsum(sizes) - sizes, sizes[which]
        ends = np.cumsum(n)
        at = np.repeat(firsts[which] - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0)
        payload = np.frombuffer(b"".join(ids), "<u4")[at].tobytes()
        bounds = (4 * np.r_[0, ends][offsets]).tolist()
        return (payload[lo:hi] for lo, hi in zip(bounds, bounds[1:]))

    def by_parts(self, text: str) -> bytes:
        """Ids of a text with added tokens or unusual separators."""
        parts = self.find_added.split(text) if self.find_added is not None else [text]
        return b"".join(self.added[p] if k % 2 else b"".join(map(self.known.__getitem__, self.stretches(p))) for k, p in enumerate(parts))

    def by_library(self, text: str) -> bytes:
        return array("I", self.library.encode(text, add_special_tokens=False).ids).tobytes()

    def stretches(self, text: str) -> list[str]:
        """Normalised text between white space."""
        text = normal(text)
        return [text] if any(c in text for c in SEPARATORS) else text.split()


@functools.lru_cache(maxsize=4)
def word_encoder(path: str) -> WordEncoder:
    return WordEncoder(path)
