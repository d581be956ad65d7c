"""Suffix dedup by a depth-limited radix sort, most significant digit first.

Suffixes matter only through their first ``depth`` bytes. Neighbouring suffixes share work: each is filed under the
least byte-gram of its first bytes (chosen by content, so equal suffixes are filed alike), and the text from that gram
on is sorted once for all of them. A digit is eight bytes of text, most significant byte first. The exchange deals by
the leading digits, and each task goes on digit by digit (``windows.refined``): a group of one ends where it becomes
one, most of a corpus within a few digits. Groups that tie on all digits that their suffixes share differ in what
lies around the gram. A digest of 128 bits completes the depth for all suffixes of a file at once where whole blocks
agree. Where they do not, the suffixes of each quarter of a file share one more digit, and those that still tie get
their last digit one by one. Groups equal after it are the repeated windows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from mvgraph.llm import arrays as A
from mvgraph.llm.windows import Cutter, covered, repeated_spans

_GRAM = 12
_BITS = 20
_PARTS = 4


def sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Least of each ``width`` consecutive values, from running minima of blocks of that width in both directions."""
    n = len(x) - width + 1
    blocks = np.full(-(-len(x) // width) * width, np.iinfo(np.uint64).max, np.uint64)
    blocks[: len(x)] = x
    blocks = blocks.reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    behind = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[:n], ahead[width - 1 : width - 1 + n])


class ByteCutter(Cutter):
    def __init__(self, depth: int):
        if depth < _GRAM:
            raise ValueError(f"depth must be {_GRAM} bytes at least")
        self.width = depth
        self.span = max(1, min(depth // 2 - 8, depth - _GRAM + 1))  # gram starts that a suffix chooses among
        self.digits = max(1, (depth - self.span + 1) // 8)  # what all suffixes of a gram hold from it on
        bounds = sorted({self.span * k // _PARTS for k in range(_PARTS + 1)})
        self.parts = tuple((a, b - 1) for a, b in zip(bounds, bounds[1:], strict=False))

    def runs(self, group: list[bytes]) -> Iterator[tuple[np.ndarray, ...]]:
        size = np.fromiter(map(len, group), np.int64, len(group))
        rows = np.flatnonzero(size >= self.width)
        if not len(rows):
            return
        data = np.frombuffer(b"".join(group[i] for i in rows), np.uint8)
        end = np.cumsum(size[rows])
        step = A.BLOCK - self.width
        for i in range(0, len(data) - self.width + 1, step):
            yield from self._slice(data[i : i + step + self.width - 1], i, rows, end, size[rows])

    def _slice(self, data, at, rows, end, size):
        w, n = self.width, len(data) - self.width + 1
        digest, other = (A.Digest(A.byte_table(seed)[data]) for seed in (7, 8))
        gram = digest.prefix[_GRAM:] - digest.prefix[:-_GRAM]
        gram *= digest.down[: len(gram)]
        gram *= np.uint64(0xFF51AFD7ED558CCD)
        gram ^= gram >> np.uint64(32)
        gram *= np.uint64(0xC4CEB9FE1A85EC53)
        gram &= ~np.uint64((1 << _BITS) - 1)
        gram |= np.arange(len(gram), dtype=np.uint64)
        anchor = (sliding_least(gram, self.span)[:n] & np.uint64((1 << _BITS) - 1)).astype(np.int64)
        # runs of suffixes that choose one gram, cut at the ends of documents
        new = np.empty(n, bool)
        new[0] = True
        new[1:] = anchor[1:] != anchor[:-1]
        lo, hi = np.searchsorted(end, (at, at + n - 1), "right")
        stop = np.zeros(n + 1, np.int64)
        for k in range(lo, min(hi, len(end) - 1) + 1):
            first, last = max(0, end[k] - size[k] - at), min(n, end[k] - w + 1 - at)
            if last > first:
                stop[first] += 1
                stop[last] -= 1
                new[first] = True
                if last < n:
                    new[last] = True
        live = np.cumsum(stop[:n]) > 0
        head = np.flatnonzero(new)
        length = np.diff(np.append(head, n))
        keep = live[head]
        p, length = head[keep], length[keep]
        if not len(p):
            return
        a = anchor[p]
        place = A.mix((a - p).astype(np.uint64))
        k = np.searchsorted(end, p + at, "right")
        wide = np.lib.stride_tricks.sliding_window_view(data, 8 * self.digits)
        for i in range(0, len(p), 1 << 16):
            j = slice(i, i + (1 << 16))
            key = wide[a[j]].view(">u8").astype("<u8")
            block = np.stack([x.span(p[j], p[j] + length[j] + w - 1) + place[j] for x in (digest, other)], 1)
            far = (a - p)[j]
            part = np.zeros((len(far), len(self.parts)), np.uint64)
            for q, (near, most) in enumerate(self.parts):  # all windows at these distances from the gram hold what lies between
                own = (far >= near) & (far - length[j] + 1 <= most)
                part[own, q] = digest.span(a[j][own] - near, a[j][own] - most + w)
            yield rows[k[j]], p[j] + at - (end[k[j]] - size[k[j]]), length[j], key, block, part, far

    def windows(self, text: bytes, start: np.ndarray) -> np.ndarray:
        data, out = np.frombuffer(text, np.uint8), np.empty((len(start), 2), np.uint64)
        cut = np.flatnonzero(np.diff(start // A.BLOCK)) + 1
        for a, b in zip([0, *cut], [*cut, len(start)], strict=True):
            if b > a:
                lo, hi = int(start[a]), int(start[b - 1]) + self.width
                for k, seed in enumerate((7, 8)):
                    out[a:b, k] = A.Digest(A.byte_table(seed)[data[lo:hi]]).span(start[a:b] - lo, start[a:b] - lo + self.width)
        return out


def _cut(batches):
    for batch in A.small(batches):
        rows = []
        for text, (start, end) in zip(A.texts(batch.column(1)), covered(batch.column(2).to_pylist(), batch.column(3).to_pylist()), strict=True):
            kept, last = [], 0
            for a, b in zip(start, end, strict=True):
                kept.append(text[last:a])
                last = b
            rows.append((len(text), int((end - start).sum()), b"".join([*kept, text[last:]]), np.stack((start, end), 1).tolist()))
        n, gone, kept, spans = zip(*rows, strict=True) if rows else ((),) * 4
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.binary()), pa.array(spans, pa.list_(pa.list_(pa.int64())))], ["id", "n_bytes", "n_removed", "kept", "spans"])


def remove_repeated_bytes(docs: DataFrame, depth: int = 400, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_bytes, n_removed, kept, spans): bytes that no ``depth``-byte string found more than once covers.

    Every occurrence goes, overlapping ones and those in one document included; ``spans`` are the maximal removed runs
    and ``kept`` the rest, as bytes: a cut may fall inside a character. Null text: empty. Null id: kept. Repeated rows
    (same id, same text): one document. Other columns are ignored. An empty table gives an empty result.
    """
    return repeated_spans(docs, ByteCutter(depth), False, id_col, text_col).mapInArrow(_cut, "id long, n_bytes long, n_removed long, kept binary, spans array<array<long>>")
