"""Tokenising with public vocabularies: exact counts and ids of whole texts.

A document of at most chunk_chars characters is encoded in units.  A unit is a run of plain white space and the run of other
characters after it.  The byte-level pre-tokeniser never joins a character that isn't white space with white space after it,
and it looks ahead only, so encoding units one by one gives the tokens of the text; units are remembered, since most recur.
A text with any other white space (where library and Python might disagree on what white space is) isn't cut into units.

A longer document goes through overlap resynchronisation: overlapping chunks are encoded with offsets, and neighbouring
chunks are spliced where both have a pre-token boundary that no text outside the chunk can change.  If an overlap has no
such boundary it is doubled, up to joining both chunks.
"""

from __future__ import annotations

import itertools
import os
import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

UNIT = re.compile(r"[ \t\n\r]*[^ \t\n\r]+|[ \t\n\r]+")
ODD_SPACE = re.compile(r"[^\S \t\n\r]")
#: Longer units are encoded where they stand and not remembered.
LONG_UNIT = 64


def tokenizer_path(name: str) -> str:
    from patternshare import _tokenizer_assets

    return _tokenizer_assets.path(name) if not os.path.isabs(name) else name


class UnitTokenizer:
    """Exact encoding by a tokenizers file, with a memory of units of at most memory bytes, as estimated from above."""

    def __init__(self, name: str, chunk_chars: int = 1 << 15, overlap: int = 256, memory: int = 1 << 27):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        os.environ["RAYON_NUM_THREADS"] = "1"
        from tokenizers import Tokenizer

        self.t = Tokenizer.from_file(tokenizer_path(name))
        self.t.no_truncation()
        self.t.no_padding()
        self.chunk, self.overlap, self.memory = chunk_chars, overlap, memory
        self.counts: dict[str, int] = {}
        self.ids: dict[str, bytes] = {}
        self.widened = self.held = 0
        #: Characters near a chunk's end whose pre-tokens text beyond the end may change: the longest added string and one ahead.
        self.guard = 1 + max([15, *(len(x.content) for x in self.t.get_added_tokens_decoder().values())])

    def _many(self, texts: list[str], known: dict, value: Callable, join: Callable) -> list:
        out: list = [None] * len(texts)
        units: list[tuple[int, list[str]]] = []
        missing: set[str] = set()
        for i, x in enumerate(texts):
            if len(x) > self.chunk:
                out[i] = join(value(e.ids[lo:hi]) for e, lo, hi in self.spliced(x))
            elif ODD_SPACE.search(x):
                out[i] = value(self.t.encode(x, add_special_tokens=False).ids)
            else:
                units.append((i, u := UNIT.findall(x)))
                missing.update(itertools.filterfalse(known.__contains__, u))
        if self.held > self.memory:
            known.clear()
            self.held = 0
            missing = {u for _, us in units for u in us}
        once: dict = {}
        for into, part in ((once, [u for u in missing if len(u) > LONG_UNIT]), (known, [u for u in missing if len(u) <= LONG_UNIT])):
            for lo in range(0, len(part), 20_000):
                some = part[lo : lo + 20_000]
                encodings = self.t.encode_batch_fast(some, add_special_tokens=False)
                into.update(zip(some, map(len, encodings) if value is len else (value(e.ids) for e in encodings), strict=True))
            if into is known:
                self.held += sum(200 + 8 * len(u) for u in part)
        for i, u in units:
            out[i] = join(map(known.__getitem__, u)) if not once else join(once[x] if x in once else known[x] for x in u)
        return out

    def count_many(self, texts: list[str]) -> list[int]:
        return self._many(texts, self.counts, len, sum)

    def encode_many(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian uint16."""
        return self._many(texts, self.ids, pack, b"".join)

    def spliced(self, text: str) -> Iterator[tuple[object, int, int]]:
        """Encodings of overlapping chunks and which of their tokens, in order, make up the text's tokens."""
        n, begin, end = len(text), 0, min(len(text), self.chunk)
        now, skip = self.t.encode(text[:end], add_special_tokens=False), 0
        while end < n:
            wide = self.overlap
            while True:
                at = max(begin, end - wide)
                stop = min(n, end - self.overlap + self.chunk)
                after = self.t.encode(text[at:stop], add_special_tokens=False)
                cut = common_boundary(now, begin, skip, end, after, at, self.guard)
                if cut or at == begin:
                    break
                wide *= 2
                self.widened += 1
            if cut:
                yield now, skip, cut[0]
                now, begin, end, skip = after, at, stop, cut[1]
            else:  # no boundary in the whole chunk: both are encoded as one, from the last splice on
                now, end = self.t.encode(text[begin:stop], add_special_tokens=False), stop
        yield now, skip, len(now)


def common_boundary(a: object, a_at: int, a_skip: int, a_end: int, b: object, b_at: int, guard: int) -> tuple[int, int] | None:
    """Indexes in a and b of a pre-token that begins at the same character in both, where neither chunk's end matters.

    a's pre-tokens are right from its token a_skip up to guard characters before its end.  From a boundary of both on, b's are
    right too, since a match depends on the characters from its start on only; a special string can't lie across a boundary
    that a has seen whole.
    """
    starts: dict[int, int] = {}
    words, offsets = b.word_ids, b.offsets
    for i, (w, (s, _)) in enumerate(zip(words, offsets, strict=True)):
        if b_at + s > a_end:
            break
        if i == 0 or w != words[i - 1]:
            starts[b_at + s] = i
    words, offsets = a.word_ids, a.offsets
    for i in range(len(words) - 1, a_skip, -1):
        s = a_at + offsets[i][0]
        if s < b_at + guard:
            return None
        if s <= a_end - guard and words[i] != words[i - 1] and offsets[i][0] >= offsets[i - 1][1] and s in starts:
            return i, starts[s]
    return None


def pack(ids: list[int]) -> bytes:
    return np.asarray(ids, np.uint16).tobytes()


_HELD: dict[tuple, UnitTokenizer] = {}


def held(name: str, chunk_chars: int, overlap: int) -> UnitTokenizer:
    """One tokenizer for each Python worker, so that its memory of units outlives a task."""
    key = (name, chunk_chars, overlap)
    if key not in _HELD:
        _HELD[key] = UnitTokenizer(name, chunk_chars, overlap)
    return _HELD[key]


def count_tokens(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json", limit: int = 512, id_col: str = "doc_id", text_col: str = "text", chunk_chars: int = 1 << 15, overlap: int = 256) -> DataFrame:
    """Tokens of every whole text: (id, n_bytes, n_tokens, over_limit).

    A null text counts as empty, an empty text has no token; a null id stays null; equal rows give equal rows; other columns
    of docs aren't looked at.  Memory: one Arrow batch, one chunk's encoding and the bounded memory of units.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = held(tokenizer, chunk_chars, overlap)
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                texts = [x or "" for x in part.column(1).to_pylist()]
                n = np.array(t.count_many(texts), np.int64)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(np.fromiter((len(x.encode()) for x in texts), np.int64, len(texts))), pa.array(n), pa.array(n > limit)], names=["id", "n_bytes", "n_tokens", "over_limit"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, f"id {kind}, n_bytes long, n_tokens long, over_limit boolean").withColumnRenamed("id", id_col)
