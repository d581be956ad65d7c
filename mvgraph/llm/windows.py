"""Repeated fixed-length windows over all documents: the exchange passes behind the two substring operators.

Every window picks one *anchor* by its own content alone, so equal windows pick anchors at equal places. Windows of one
document that share an anchor form a run ``[p, p + n)``. A run travels as one record: ``key``, digits of what every
window of the anchor contains, and ``block``, a digest of 128 bits of all that the run covers.

1. Map: runs of each split, runs with equal key and block merged before they move: a passage held by a third of all
   documents sends one record a task. Exchange by the leading digits of the key.
2. Passes from the most significant digit on (``refined``): records that are alone in their group leave before the next
   digit, for their windows are unique. Equal blocks decide all their windows at once. Where a group of equal keys
   holds several blocks, one representative of each is *probed*, as far as it ties with another in one more digit,
   which each part of a run's windows has of its own.
3. Probes: the documents concerned send one digest of 128 bits a window, again merged before they move; equal digests
   are equal windows.

``first=True`` spares the earliest occurrence by (doc_id, position); otherwise every occurrence goes.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage
from mvgraph.llm import arrays as A

SPAN = np.dtype([("d", "<i8"), ("c", "<u4"), ("s", "<u4"), ("e", "<u4")])
_PLACE = [("d", "<i8"), ("c", "<u4"), ("p", "<u4")]
PACKED = "kind int, part int, payload binary"
_RUNS, _SPANS, _PROBES = 0, 1, 2
#: Bytes of records that a map task merges at a time.
FLUSH = 24 << 20
#: Leading digits of a key by which records are dealt.
LEAD = 4


class Cutter:
    """What an operator brings: units of a text, runs of its windows, digests of single windows. All static."""

    width: int
    #: digits of a key
    digits: int
    #: bounds of the distances from a window to its anchor that share one more digit, each part's least and greatest; none: a run has one part
    parts: tuple[tuple[int, int], ...] = ()

    def runs(self, group: list[bytes]) -> Iterator[tuple[np.ndarray, ...]]:
        """(document's place in the group, p, n, key, block, part, anchor - p) as arrays; key has ``digits`` columns, block two, part one for each part."""
        raise NotImplementedError

    def windows(self, text: bytes, start: np.ndarray) -> np.ndarray:
        """Digests of the windows that start there, two columns."""
        raise NotImplementedError

    def run_type(self) -> np.dtype:
        return np.dtype([("key", "<u8", (self.digits,)), ("block", "<u8", (2,)), ("part", "<u8", (len(self.parts),)), *_PLACE, ("n", "<u2"), ("o", "<u2"), ("m", "u1")])


#: A single window: its digest is all its key.
WIN = np.dtype([("key", "<u8", (2,)), *_PLACE, ("m", "u1")])


def refined(columns: list[np.ndarray], marks: tuple[int, ...]) -> tuple[np.ndarray, list[np.ndarray]]:
    """Radix sort from the most significant digit: the order of the rows, and True at the first row of each group of rows
    equal in as many leading columns as each mark says. A group of one is settled and takes part in no later pass."""
    n = len(columns[0])
    order, new, found = np.arange(n), np.zeros(n, bool), {}
    new[:1] = True
    for k, digit in enumerate(columns, 1):
        alone = new & np.append(new[1:], True)
        tied = np.flatnonzero(~alone)
        if len(tied):
            rows = order[tied]
            group, value = np.cumsum(new[tied]), digit[rows]
            by = np.lexsort((value, group))
            order[tied], value = rows[by], value[by]
            new[tied] |= A.firsts(group, value)  # groups keep their places
        if k in marks:
            found[k] = new.copy()
    return order, [found[k] for k in marks]


def _doc_part(x: np.ndarray, n: int) -> np.ndarray:
    return A.dealt(x["d"].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + x["c"], n)


def merged(spans: np.ndarray) -> np.ndarray:
    """The same positions as few spans, sorted by document."""
    if len(spans) < 2:
        return spans
    spans = spans[np.lexsort((spans["s"], spans["c"], spans["d"]))]
    new_doc = A.firsts(spans["d"], spans["c"])
    shift = np.cumsum(new_doc).astype(np.int64) << 33
    start, reach = spans["s"] + shift, np.maximum.accumulate(spans["e"] + shift)
    new = new_doc.copy()
    new[1:] |= start[1:] > reach[:-1]
    out = spans[new]
    out["e"] = (reach - shift)[np.concatenate((np.flatnonzero(new)[1:] - 1, [len(spans) - 1]))]
    return out


def _spans(x: np.ndarray, end: np.ndarray) -> np.ndarray:
    out = np.empty(len(x), SPAN)
    out["d"], out["c"], out["s"], out["e"] = x["d"], x["c"], x["p"], end
    return out


def _send(kind: int, records: np.ndarray, part: np.ndarray) -> Iterator[pa.RecordBatch]:
    import zstandard

    packed = zstandard.ZstdCompressor(level=1).compress
    for target, payload in A.deal(records, part):
        yield _row(kind, target, packed(payload) if kind == _RUNS else payload)


def _row(kind: int, part: int, payload: bytes) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([kind], pa.int32()), pa.array([part], pa.int32()), pa.array([payload], pa.binary())], ["kind", "part", "payload"])


def _settle(x: np.ndarray, first: bool) -> tuple[np.ndarray, ...]:
    """Sorted records; True at the first of each key, of each key and block, and where the record's windows go."""
    digits = [*x["key"].T, *(x["block"].T if "block" in x.dtype.names else ())]
    order, (key, block, place) = refined([*digits, x["d"], x["c"], x["p"]], (x["key"].shape[1], len(digits), len(digits) + 3))
    x, key, block = x[order[place]], key[place], block[place]  # a repeated row is one document
    if first:
        return x, key, block, ~block
    size = np.diff(np.append(np.flatnonzero(block), len(x)))
    many = np.add.reduceat(x["m"].astype(np.int64), np.flatnonzero(block)) > 0 if len(x) else np.zeros(0, bool)
    return x, key, block, np.repeat((size > 1) | many, size)


def _target(x: np.ndarray, n: int) -> np.ndarray:
    lead = x["key"][:, 0].copy()
    for k in range(1, min(LEAD, x["key"].shape[1])):
        lead = A.mix(lead) + x["key"][:, k]
    return A.dealt(lead, n)


def _local(x: np.ndarray, first: bool, n: int, ends: Callable, kind: int) -> Iterator[pa.RecordBatch]:
    x, _, head, gone = _settle(x, first)
    spans = merged(_spans(x[gone], ends(x[gone])))
    yield from _send(_SPANS, spans, _doc_part(spans, n))
    out = x[head]
    out["m"] = gone[head] if not first else 0
    yield from _send(kind, out, _target(out, n))


def _map_runs(cutter: Cutter, first: bool, n: int) -> Callable:
    kind = cutter.run_type()

    def ends(x):
        return x["p"] + (x["n"].astype(np.uint32) + np.uint32(cutter.width - 1))

    def run(batches):
        held, total = [], 0
        for batch in A.small(batches):
            doc, text = A.ids(batch.column(0)), A.texts(batch.column(1))
            for a, b in A.grouped(map(len, text)):
                group = text[a:b]
                sums = np.fromiter(map(zlib.crc32, group), np.uint32, b - a)
                for row, p, size, key, block, part, far in cutter.runs(group):
                    x = np.zeros(len(row), kind)
                    x["key"], x["block"], x["d"], x["c"], x["p"], x["n"], x["o"] = key, block, doc[a:b][row], sums[row], p, size, far
                    if cutter.parts:
                        x["part"] = part
                    held.append(x)
                    total += x.nbytes
                    if total >= FLUSH:
                        yield from _local(np.concatenate(held), first, n, ends, _RUNS)
                        held, total = [], 0
        if total:
            yield from _local(np.concatenate(held), first, n, ends, _RUNS)

    return run


def _gathered(batches, dtype: np.dtype, kind: int) -> Iterator:
    """Passes on rows of other kinds; last, what the rows of this kind hold."""
    import zstandard

    own, unpacked = [], zstandard.ZstdDecompressor().decompress
    for batch in batches:
        for k, part, payload in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            if k == kind:
                own.append(unpacked(payload))
            else:
                yield _row(k, part, payload), None
    yield None, A.unpack(own, dtype)


def _reduce_runs(cutter: Cutter, first: bool, n: int) -> Callable:
    kind = cutter.run_type()

    def run(batches):
        for row, x in _gathered(batches, kind, _RUNS):
            if row is not None:
                yield row
                continue
            if not len(x):
                return
            x, key, head, gone = _settle(x, first)
            spans = merged(_spans(x[gone], x[gone]["p"] + (x[gone]["n"].astype(np.uint32) + np.uint32(cutter.width - 1))))
            yield from _send(_SPANS, spans, _doc_part(spans, n))
            group = np.cumsum(key) - 1
            several = head & (np.bincount(group, weights=head)[group] > 1)
            x, group = x[several], group[several]
            for k, (near, far) in enumerate(cutter.parts or ((-0xFFFF, 0xFFFF),)):
                start = np.maximum(x["o"].astype(np.int64) - far, 0)  # windows of the run at these distances
                end = np.minimum(x["o"].astype(np.int64) - near + 1, x["n"])
                some = np.flatnonzero(end > start)
                if cutter.parts and len(some):
                    order, (new,) = refined([group[some], x["part"][some, k]], (2,))
                    some = some[order[~(new & np.append(new[1:], True))]]
                probe = x[some]
                probe["p"], length = probe["p"] + start[some].astype(np.uint32), (end - start)[some]
                probe = _spans(probe, probe["p"] + length.astype(np.uint32))
                yield from _send(_PROBES, probe, _doc_part(probe, n))

    return run


def _map_windows(cutter: Cutter, first: bool, n: int) -> Callable:
    def ends(x):
        return x["p"] + np.uint32(cutter.width)

    def run(batches):
        held, total = [], 0
        for batch in batches:
            for doc, check, text, probes in zip(*(batch.column(k).to_pylist() for k in range(2)), A.texts(batch.column(2)), batch.column(3).to_pylist(), strict=True):
                spans = np.frombuffer(probes, "<u4").reshape(-1, 2)
                size = (spans[:, 1] - spans[:, 0]).astype(np.int64)
                start = np.repeat(spans[:, 0] - (np.cumsum(size) - size), size) + np.arange(size.sum())
                x = np.zeros(len(start), WIN)
                x["key"], x["d"], x["c"], x["p"] = cutter.windows(text, start), doc, check, start
                held.append(x)
                total += x.nbytes
                if total >= FLUSH:
                    yield from _local(np.concatenate(held), first, n, ends, _RUNS)
                    held, total = [], 0
        if total:
            yield from _local(np.concatenate(held), first, n, ends, _RUNS)

    return run


def _reduce_windows(cutter: Cutter, first: bool, n: int) -> Callable:
    def run(batches):
        for row, x in _gathered(batches, WIN, _RUNS):
            if row is not None:
                yield row
            elif len(x):
                x, _, _, gone = _settle(x, first)
                spans = merged(_spans(x[gone], x[gone]["p"] + np.uint32(cutter.width)))
                yield from _send(_SPANS, spans, _doc_part(spans, n))

    return run


def _per_document(batches):
    """One row a document: its spans, its probes."""
    own: dict[int, list[bytes]] = {_SPANS: [], _PROBES: []}
    for batch in batches:
        for k, payload in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True):
            own[k].append(payload)
    x = [merged(A.unpack(own[k], SPAN)) for k in (_SPANS, _PROBES)]
    docs: dict[tuple, list[bytes | None]] = {}
    for k, spans in enumerate(x):
        pairs = np.stack((spans["s"], spans["e"]), 1).astype("<u4") if len(spans) else np.zeros((0, 2), "<u4")
        cut = np.flatnonzero(A.firsts(spans["d"], spans["c"]))
        for a, b in zip(cut, np.append(cut, len(spans))[1:], strict=True):
            docs.setdefault((int(spans["d"][a]), int(spans["c"][a])), [None, None])[k] = pairs[a:b].tobytes()
    todo = list(docs.items())
    for i in range(0, len(todo), 4096):
        part = todo[i : i + 4096]
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k, _ in part], pa.int64()), pa.array([k[1] for k, _ in part], pa.int64()), pa.array([v[0] for _, v in part], pa.binary()), pa.array([v[1] for _, v in part], pa.binary())], ["__d", "__c", "spans", "probes"])


def covered(batch_spans: list[bytes | None], more: list[bytes | None]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Disjoint spans of each document from both passes."""
    for a, b in zip(batch_spans, more, strict=True):
        x = np.frombuffer((a or b"") + (b or b""), "<u4").reshape(-1, 2).astype(np.int64)
        yield A.union_of(x[:, 0], x[:, 1])


def repeated_spans(docs: DataFrame, cutter: Cutter, first: bool, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows of docs (id, text) with ``spans`` and ``more``: packed (start, end) pairs of units to remove; null if none.

    Nothing is gathered on the driver. The texts move once (the exchange is used by both joins); all else that moves is
    packed records. A null id is kept and tells no order but the lowest; rows that repeat an id with another text are
    documents of their own.
    """
    spark = docs.sparkSession
    n = A.partitions(spark)
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    runs = base.mapInArrow(A.tidy(_map_runs(cutter, first, n)), PACKED)
    decided = A.exchange(runs, n).mapInArrow(A.tidy(_reduce_runs(cutter, first, n)), PACKED)
    schema = "__d long, __c long, spans binary, probes binary"
    found = cut_lineage(A.exchange(decided, n).mapInArrow(_per_document, schema))
    # both joins read the same columns of it, so that its exchange is one and is used twice
    keyed = base.select(*A.key_of(F.col("id"), F.col("text")), "text").repartition(n, "__d", "__c")
    probes = found.where(F.col("probes").isNotNull()).select("__d", "__c", "probes")
    windows = keyed.join(probes.hint("shuffle_hash"), ["__d", "__c"]).select("__d", "__c", "text", "probes").mapInArrow(A.tidy(_map_windows(cutter, first, n)), PACKED)
    late = A.exchange(A.exchange(windows, n).mapInArrow(_reduce_windows(cutter, first, n), PACKED), n).mapInArrow(_per_document, schema)
    return (
        keyed.join(found.where(F.col("spans").isNotNull()).select("__d", "__c", "spans").hint("shuffle_hash"), ["__d", "__c"], "left")
        .join(late.select("__d", "__c", F.col("spans").alias("more")).hint("shuffle_hash"), ["__d", "__c"], "left")
        .select(F.nullif("__d", F.lit(A.NO_ID)).alias("id"), "text", "spans", "more")
    )
