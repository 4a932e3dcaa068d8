"""Token counts by heap-and-linked-list byte-pair merging (operator 4), and token ids for packing.

A text is normalised and cut into words as the vocabulary file's tokenizer does it. For most texts (no character beyond
the simple range, no special string) two compiled patterns of Python do that; every other text goes through the
library's own normaliser and splitter. A word's symbols form a doubly linked list, its adjacent pairs a heap of ranks:
popping the lowest rank and merging until none is left, the count is the initial symbols less the merges, and no ids
are made.

Defined results: null counts as empty; an empty or blank text has no tokens; a special string inside a text is one token.
"""

from __future__ import annotations

import heapq
import json
import os
import re
import struct
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from cellbound.llm.common import map_arrow, slices, text_bytes, without

LIMIT = 2048
#: Chunks of at most so many characters are remembered by a worker, up to a number; when full it starts anew. Results don't
#: depend on either.
LONGEST, REMEMBERED = 64, 600_000
#: Characters for which Python's classes may differ from the vocabulary's patterns.
UNUSUAL = re.compile("[\x1c-\x1f\x85\xa0²³¹¼½¾İɐ-\U0010ffff]")
WORD = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\s\w]|_)+")

_LOADED: dict[str, "Vocabulary"] = {}


def byte_chars() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    names = {b: chr(b) for b in plain}
    spare = iter(range(256, 512))
    return [names.get(b) or chr(next(spare)) for b in range(256)]


class Vocabulary:
    """A vocabulary file with the library's splitter, and merging of our own."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.path = path
        self.library = Tokenizer.from_file(path)
        self.bare = Tokenizer(self.library.model)  # for words that are normalised and split already
        self.special = [x.content for x in self.library.get_added_tokens_decoder().values()]
        self.special_split = re.compile("|".join(map(re.escape, self.special))) if self.special else None
        self.chars = byte_chars()
        self.counts: dict[str, int] = {}
        self.ids: dict[str, bytes] = {}

    @cached_property
    def model(self) -> tuple[dict[tuple[str, str], int], str]:
        """Ranks of the pairs, and what the last symbol of a word ends with; only counting needs them."""
        with open(self.path) as f:
            spec = json.load(f)["model"]
        return {tuple(x) if isinstance(x, list) else tuple(x.split(" ")): i for i, x in enumerate(spec["merges"])}, spec.get("end_of_word_suffix") or ""

    def simple(self, text: str) -> bool:
        return not UNUSUAL.search(text) and not any(x in text for x in self.special)

    # ------------------------------------------------------------ counting
    def merge_count(self, symbols: list[str]) -> int:
        """Symbols left after all merges in order of rank, leftmost first."""
        n = len(symbols)
        rank, _ = self.model
        heap = [(r, i) for i in range(n - 1) if (r := rank.get((symbols[i], symbols[i + 1]))) is not None]
        if not heap:
            return n
        heapq.heapify(heap)
        sym = [*symbols]
        after, before = [*range(1, n), -1], [*range(-1, n - 1)]
        left = n
        while heap:
            r, i = heapq.heappop(heap)
            j = after[i]
            if j < 0 or sym[i] is None or rank.get((sym[i], sym[j])) != r:
                continue  # one of the pair has been merged meanwhile
            sym[i], sym[j] = sym[i] + sym[j], None
            k = after[i] = after[j]
            left -= 1
            if k >= 0:
                before[k] = i
                if (s := rank.get((sym[i], sym[k]))) is not None:
                    heapq.heappush(heap, (s, i))
            after[j] = -1
            h = before[i]
            if h >= 0 and (s := rank.get((sym[h], sym[i]))) is not None:
                heapq.heappush(heap, (s, h))
        return left

    def word_count(self, word: str) -> int:
        symbols = [self.chars[b] for b in word.encode()]
        symbols[-1] += self.model[1]
        return self.merge_count(symbols)

    def count(self, text: str) -> int:
        if self.simple(text):
            return self._sum(text.lower().split())
        parts = self.special_split.split(text) if self.special_split else [text]
        total = len(parts) - 1
        for part in parts:
            for word, _ in self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(part)) if part else ():
                total += self.merge_count([*word[:-1], word[-1] + self.model[1]])
        return total

    def _sum(self, chunks: list[str]) -> int:
        """Tokens of blank-separated chunks; words never span blanks, so a chunk's count is its own."""
        known = self.counts
        got = list(map(known.get, chunks))
        if None in got:
            if len(known) > REMEMBERED:
                known.clear()
            for i, g in enumerate(got):
                if g is None:
                    c = chunks[i]
                    g = known.get(c)
                    if g is None:
                        words = WORD.findall(c)
                        if len(words) == 1:
                            g = self.word_count(c)
                        else:
                            g = 0
                            for w in words:
                                n = known.get(w)
                                if n is None:
                                    n = self.word_count(w)
                                    if len(w) <= LONGEST:
                                        known[w] = n
                                g += n
                        if len(c) <= LONGEST:
                            known[c] = g
                    got[i] = g
        return sum(got)

    # ------------------------------------------------------------ ids
    def encode(self, text: str) -> bytes:
        """The library's ids as little-endian 32-bit numbers, words looked up where that gives the same."""
        if not self.simple(text):
            return pack_ids(self.library.encode(text, add_special_tokens=False).ids)
        chunks = text.lower().split()
        known = self.ids
        got = list(map(known.get, chunks))
        if None in got:
            if len(known) > REMEMBERED:
                known.clear()
            parts = {c: WORD.findall(c) for c, g in zip(chunks, got) if g is None}
            new = list({w for words in parts.values() for w in words if w not in known})
            chars = self.chars
            spelled = ["".join([chars[b] for b in w.encode()]) for w in new]
            own = {w: pack_ids(e.ids) for w, e in zip(new, self.bare.encode_batch_fast(spelled, add_special_tokens=False))}
            for c, words in parts.items():
                if len(words) != 1:
                    own[c] = b"".join([own[w] if w in own else known[w] for w in words])
            known.update(own if max(map(len, own), default=0) <= LONGEST else {w: x for w, x in own.items() if len(w) <= LONGEST})
            got = [own[c] if g is None else g for c, g in zip(chunks, got)]
        return b"".join(got)


def pack_ids(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


def vocabulary(path: str) -> Vocabulary:
    """The vocabulary, read once in each worker."""
    if path not in _LOADED:
        _LOADED[path] = Vocabulary(path)
    return _LOADED[path]


def token_counts(docs: DataFrame, path: str, text: str = "text", limit: int = LIMIT, keep_text: bool = True) -> DataFrame:
    """``docs`` with n_bytes, n_tokens and over_limit; columns of these names are replaced."""
    docs = without(docs, "n_bytes", "n_tokens", "over_limit")
    kept = [f for f in docs.schema.fields if keep_text or f.name != text]
    schema = T.StructType([*kept, T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType()), T.StructField("over_limit", T.BooleanType())])

    def run(batch: pa.RecordBatch) -> Iterator[dict]:
        v = vocabulary(path)
        column = batch.column(batch.schema.get_field_index(text)).cast(pa.large_string()).fill_null("")
        _, offsets = text_bytes(column)
        n = np.zeros(batch.num_rows, np.int64)
        for i, j in slices(offsets):
            n[i:j] = [v.count(x) for x in column.slice(i, j - i).to_pylist()]
        yield {f.name: batch.column(batch.schema.get_field_index(f.name)) for f in kept} | {"n_bytes": np.diff(offsets), "n_tokens": n, "over_limit": n > limit}

    return map_arrow(docs, run, schema)
