"""Substring dedup by recompression: words after the first occurrence of a repeated window go.

Each round names maximal runs of one symbol, then pairs whose first symbol falls in the left and whose second in the
right half of the alphabet. A name is a 64-bit digest of what it stands for, so all tasks of the cluster give equal
runs and pairs the same name without an exchange a round. Along with a symbol goes its *reach*: the words that decided
it. A symbol whose reach lies inside a window is interior to it, and every equal window holds the same symbol at the
same place. Windows therefore meet at interior symbols (``windows.py``): a shared symbol with equal reach reveals a
repeat, the name of the whole block, or of the single window, verifies it.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from mvgraph.llm import arrays as A
from mvgraph.llm.windows import Cutter, covered, repeated_spans

#: Rounds of naming. Windows without an interior symbol of the last round use one of an earlier round; every word is one of round 0.
ROUNDS = 2
_SLICE = 1 << 18
_IDX = np.uint64((1 << 20) - 1)


def _odd(x: int) -> np.uint64:
    return np.uint64(x | 1)


class Symbols:
    """A level of the parse: name, first word, reach (words lo..hi decided it), and where documents begin."""

    def __init__(self, name, start, lo, hi, bar, total):
        self.name, self.start, self.lo, self.hi, self.bar, self.total = name, start, lo, hi, bar, total

    def beyond(self) -> tuple[np.ndarray, np.ndarray]:
        """Reach of the left and right neighbour; one word outside where there is none."""
        left = np.concatenate(([-1], self.lo[:-1]))
        left[self.bar] = self.start[self.bar] - 1
        right = np.concatenate((self.hi[1:], [self.total]))
        last = np.flatnonzero(self.bar[1:])
        right[last] = self.start[1:][last]
        return left, right

    def runs_named(self) -> Symbols:
        left, right = self.beyond()
        same = np.concatenate(([False], (self.name[1:] == self.name[:-1]) & ~self.bar[1:]))
        head = np.flatnonzero(~same)
        size = np.diff(np.append(head, len(same)))
        name = self.name[head]
        long = size > 1
        name[long] = A.mix(name[long] * _odd(0x2545F4914F6CDD1C) + size[long].astype(np.uint64))
        return Symbols(name, self.start[head], left[head], right[head + size - 1], self.bar[head], self.total)

    def pairs_named(self, salt: int) -> Symbols:
        left, right = self.beyond()
        right_half = (A.mix(self.name + np.uint64(salt)) >> np.uint64(63)).astype(bool)
        first = np.zeros(len(self.name), bool)
        first[:-1] = ~right_half[:-1] & right_half[1:] & ~self.bar[1:]
        second = np.concatenate(([False], first[:-1]))
        name, lo, hi = self.name.copy(), self.lo.copy(), self.hi.copy()
        i = np.flatnonzero(first)
        name[i] = A.mix(self.name[i] * _odd(0x9FB21C651E98DF24) + A.mix(self.name[i + 1]) * _odd(0xC2B2AE3D27D4EB4E))
        hi[i] = self.hi[i + 1]
        alone = ~first & ~second
        lo[alone & right_half] = left[alone & right_half]
        hi[alone & ~right_half] = right[alone & ~right_half]
        keep = ~second
        return Symbols(name[keep], self.start[keep], lo[keep], hi[keep], self.bar[keep], self.total)


def parse(words: np.ndarray, bar: np.ndarray, rounds: int = ROUNDS) -> list[Symbols]:
    """Levels 0 to rounds over word digests; bar is True at the first word of each document."""
    place = np.arange(len(words))
    out = [Symbols(words, place, place, place, bar, len(words))]
    for k in range(rounds):
        out.append(out[-1].runs_named().pairs_named(k * 0x1000193))
    return out


def _least(level: Symbols, p: np.ndarray, width: int) -> np.ndarray:
    """For the window at p: the interior symbol of least rank, by position; -1 if none."""
    a, b = np.searchsorted(level.lo, p, "left"), np.searchsorted(level.hi, p + width, "left")
    out = np.full(len(p), -1)
    some = np.flatnonzero(b > a)
    if not len(some):
        return out
    a, size = a[some], (b - a)[some]
    tables = [(A.mix(level.name ^ np.uint64(0x5851F42D4C957F2D)) & ~_IDX) | np.arange(len(level.name), dtype=np.uint64)]
    while (1 << len(tables)) <= size.max():
        t, h = tables[-1], 1 << (len(tables) - 1)
        tables.append(np.minimum(t[: len(t) - h], t[h:]))
    k = np.frexp(size.astype(np.float64))[1] - 1
    for j, t in enumerate(tables):
        own = np.flatnonzero(k == j)
        x = a[own]
        out[some[own]] = (np.minimum(t[x], t[x + size[own] - (1 << j)]) & _IDX).astype(np.int64)
    return out


def _digests(words: np.ndarray) -> tuple[A.Digest, A.Digest]:
    """Two of 64 bits that tell spans of words apart independently."""
    return A.Digest(A.mix(words)), A.Digest(A.mix(words ^ np.uint64(0xA5A3564E27F886D1)))


class WordCutter(Cutter):
    digits = 2

    def __init__(self, width: int, rounds: int = ROUNDS):
        self.width, self.rounds = width, rounds

    def runs(self, group: list[bytes]) -> Iterator[tuple[np.ndarray, ...]]:
        data = np.frombuffer(b"\n".join(group), np.uint8)
        begin = np.cumsum([0, *(len(x) + 1 for x in group[:-1])])
        start, _, words = A.word_hashes(data)
        doc = np.searchsorted(begin, start, "right") - 1
        origin = np.searchsorted(start, begin)  # first word of each document
        for i in range(0, max(0, len(words) - self.width + 1), _SLICE):
            j = min(len(words), i + _SLICE + self.width - 1)
            yield from self._slice(words[i:j], doc[i:j], origin, i)

    def _slice(self, words, doc, origin, at):
        w = self.width
        p = np.flatnonzero(doc[w - 1 :] == doc[: len(doc) - w + 1])
        if not len(p):
            return
        levels = parse(words, A.firsts(doc), self.rounds)
        anchor, level = np.full(len(p), -1), np.zeros(len(p), np.int64)
        for k in range(len(levels) - 1, -1, -1):
            rest = np.flatnonzero(anchor < 0)
            if len(rest):
                anchor[rest], level[rest] = _least(levels[k], p[rest], w), k
        head = np.flatnonzero(A.firsts(anchor, level) | np.concatenate(([True], np.diff(p) != 1)) | A.firsts(doc[p]))
        size = np.diff(np.append(head, len(p)))
        pl, k, s = p[head], level[head], anchor[head]
        lo, hi, name = (np.empty(len(head), t) for t in (np.int64, np.int64, np.uint64))
        for j, x in enumerate(levels):
            own = k == j
            lo[own], hi[own], name[own] = x.lo[s[own]], x.hi[s[own]], x.name[s[own]]
        both, place = _digests(words), A.mix((lo - pl).astype(np.uint64))
        key = np.stack([A.mix(x.span(lo, hi + 1) ^ name) + k.astype(np.uint64) for x in both], 1)
        block = np.stack([x.span(pl, pl + size + w - 1) + place for x in both], 1)
        row = doc[pl]
        yield row, pl + at - origin[row], size, key, block, None, 0

    def windows(self, text: bytes, start: np.ndarray) -> np.ndarray:
        words = A.word_hashes(np.frombuffer(text, np.uint8))[2]
        return np.stack([x.span(start, start + self.width) for x in _digests(words)], 1)


def _cut(batches):
    for batch in A.small(batches):
        rows = []
        for text, spans in zip(A.texts(batch.column(1)), covered(batch.column(2).to_pylist(), batch.column(3).to_pylist()), strict=True):
            words = text.translate(_TO_SPACE).split()
            gone = int((spans[1] - spans[0]).sum())
            kept, last = [], 0
            for a, b in zip(*spans, strict=True):
                kept += words[last:a]
                last = b
            kept += words[last:]
            rows.append((len(words), gone, b" ".join(kept).decode(), np.stack(spans, 1).tolist()))
        n, gone, kept, spans = zip(*rows, strict=True) if rows else ((),) * 4
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string()), pa.array(spans, pa.list_(pa.list_(pa.int64())))], ["id", "n_words", "n_removed", "kept", "spans"])


_TO_SPACE = bytes(32 if x in b"\x0b\x0c\t\n\r" else x for x in range(256))


def remove_repeats(docs: DataFrame, width: int = 20, rounds: int = ROUNDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_words, n_removed, kept, spans): words that no window of ``width`` words repeated from earlier covers.

    A word is a maximal run without ASCII white space. Of equal windows the one with the smallest (id, position) stays.
    Null or empty text: no words. Fewer words than ``width``: all stay. Null id: counts as the lowest. Repeated rows:
    one document. Other columns are ignored. An empty table gives an empty result.
    """
    return repeated_spans(docs, WordCutter(width, rounds), True, id_col, text_col).mapInArrow(_cut, "id long, n_words long, n_removed long, kept string, spans array<array<long>>")


def sha(text: str | bytes) -> str:
    return hashlib.sha256(text if isinstance(text, bytes) else text.encode()).hexdigest()
