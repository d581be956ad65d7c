"""Best-fit packing of token sequences, improved by swaps between underfull bins.

The number of pieces of each length says all that packing needs, and there are at most ``capacity`` lengths: the driver
packs this histogram, whatever the corpus holds. A *pattern* is a multiset of lengths together with how many bins use
it. The executors then deal the pieces of each length to the slots of that length by rank.
"""

from __future__ import annotations

import functools
import json
import re
import unicodedata
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage
from mvgraph.llm import arrays as A

#: Words whose ids a worker remembers.
REMEMBERED = 500_000
_WHITE = bytes(32 if x in b"\t\n\x0b\x0c\r" else x for x in range(256))


#: The normalizer and pre-tokenizer, as in the tokenizer's file, whose words the model can be given directly.
DIRECT_NORMALIZER = {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]}
DIRECT_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Words of these characters only: visible ASCII and Latin letters, on which all Unicode versions agree.
_PLAIN = re.compile("[!-~\u00a1-\u00ac\u00ae-\u024f]+")


#: Marks that stand alone after a word of ASCII letters.
_TAIL = b".,;:!?"


@functools.lru_cache(2)
def encoder(path: str) -> Encoder:
    """One encoder a worker: the words that it knows serve all its tasks."""
    return Encoder(path)


def _byte_letters() -> dict[int, int]:
    """The letter that stands for each byte in byte-level vocabularies: visible bytes for themselves, the others from 256 on."""
    seen = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in seen]
    return {b: 256 + k for k, b in enumerate(rest)}


class Encoder:
    """Token ids of texts, word by word; right for tokenizers that split at white space before anything else.

    ASCII white space alone is split here. Ids are held as little-endian unsigned 32-bit bytes (the machine's order is taken
    to be that). Where the file's
    normalizer and pre-tokenizer are the known ones, plain words are cut here and only their parts go to the model;
    all other words, and all words of other tokenizers, go through the whole tokenizer.
    """

    def __init__(self, path: str):
        import regex
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.known: dict[bytes, bytes] = {}
        self.parts: dict[str, bytes] = {}
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        steps = (spec.get("pre_tokenizer") or {}).get("pretokenizers") or [{}]
        self.direct = spec.get("normalizer") == DIRECT_NORMALIZER and len(steps) == 2 and (steps[0].get("pattern") or {}).get("Regex") == DIRECT_SPLIT and steps[1].get("type") == "ByteLevel"
        self.special = [t["content"] for t in spec.get("added_tokens", [])]
        self.split, self.letters = regex.compile(DIRECT_SPLIT).findall, _byte_letters()

    def _learn(self, words: set[bytes]) -> None:
        slow, parts, known, get, split = [], self.parts, self.known, self.parts.get, self.split
        for w in words:
            if self.direct and w.isalpha():  # ASCII letters
                part = w.decode().lower()
                known[w] = get(part) or self._part(part)
                continue
            if self.direct and w[-1] in _TAIL and w[:-1].isalpha():
                part, tail = w[:-1].decode().lower(), chr(w[-1])
                known[w] = (get(part) or self._part(part)) + (get(tail) or self._part(tail))
                continue
            s = w.decode()
            if not self.direct or not _PLAIN.fullmatch(s) or "<|" in s and any(t in s for t in self.special):
                slow.append(w)
                continue
            s = (s if s.isascii() else unicodedata.normalize("NFC", s)).lower()
            known[w] = b"".join([get(part) or self._part(part) for part in ((s,) if s.isalpha() else split(s))])
        for i in range(0, len(slow), 20_000):
            part = slow[i : i + 20_000]
            for w, e in zip(part, self.tokenizer.encode_batch_fast([w.decode() for w in part], add_special_tokens=False), strict=True):
                self.known[w] = np.array(e.ids, "<u4").tobytes()

    def _part(self, part: str) -> bytes:
        text = part if part.isascii() else part.encode().decode("latin-1").translate(self.letters)
        ids = self.parts[part] = array("I", [t.id for t in self.tokenizer.model.tokenize(text)]).tobytes()
        return ids

    def __call__(self, texts: list[bytes]) -> Iterator[bytes]:
        known = self.known
        for t in texts:
            words = t.translate(_WHITE).split()
            ids = list(map(known.get, words))
            if None in ids:
                if len(known) > REMEMBERED:
                    known.clear()
                if len(self.parts) > REMEMBERED:
                    self.parts.clear()
                self._learn({w for w in words if w not in known})
                ids = map(known.__getitem__, words)
            yield b"".join(ids)


def _pieces(path: str, capacity: int, end_id: int, with_ids: bool):
    def run(batches):
        encode = encoder(path)
        end, step = np.array([end_id], "<u4").tobytes(), capacity * 4
        for batch in A.small(batches):
            doc, out = batch.column(0).to_pylist(), []
            for d, x in zip(doc, encode(A.texts(batch.column(1))), strict=True):
                x += end
                for k in range(0, len(x), step):
                    y = x[k : k + step]
                    out.append((d, k // step, k // 4, len(y) // 4, zlib.crc32(y), y if with_ids else None))
            for i in range(0, len(out), 20_000):
                cols = zip(*out[i : i + 20_000], strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()), strict=True)], ["id", "piece", "start", "length", "crc32", "ids"])

    return run


class Pattern:
    """Bins with equal contents: {length: pieces of it in one bin}, how many bins."""

    __slots__ = ("bins", "fill", "items")

    def __init__(self, items: dict[int, int], bins: int):
        self.items, self.bins, self.fill = items, bins, sum(k * v for k, v in items.items())

    def changed(self, out: tuple[int, ...], into: tuple[int, ...], bins: int) -> Pattern:
        items = dict(self.items)
        for x in out:
            items[x] -= 1
            if not items[x]:
                del items[x]
        for x in into:
            items[x] = items.get(x, 0) + 1
        return Pattern(items, bins)


def best_fit(histogram: dict[int, int], capacity: int) -> list[Pattern]:
    """Longest pieces first, each to the fullest bin that still holds it; equal bins are handled together."""
    by_room: dict[int, list[Pattern]] = {}
    full: list[Pattern] = []

    def put(p: Pattern) -> None:
        room = capacity - p.fill
        (by_room.setdefault(room, []) if room else full).append(p)

    for length in sorted(histogram, reverse=True):
        left = histogram[length]
        while left:
            room = min((r for r in by_room if r >= length), default=None)
            if room is None:
                each = capacity // length
                bins, rest = divmod(left, each)
                if bins:
                    put(Pattern({length: each}, bins))
                if rest:
                    put(Pattern({length: rest}, 1))
                break
            p = by_room[room].pop()
            if not by_room[room]:
                del by_room[room]
            each = room // length
            bins, rest = divmod(left, each)
            if bins >= p.bins:
                bins, rest = p.bins, 0
            used = bins + bool(rest)
            if bins:
                put(p.changed((), (length,) * each, bins))
            if rest:
                put(p.changed((), (length,) * rest, 1))
            if used < p.bins:
                put(Pattern(p.items, p.bins - used))
            left -= bins * each + rest
    return full + [p for ps in by_room.values() for p in ps]


def _gain(low: Pattern, high: Pattern, capacity: int) -> tuple[tuple[int, ...], tuple[int, ...]] | None:
    """The exchange from the emptier to the fuller bin that fills it most: a move, one for one, or two for one."""
    room, best, most = capacity - high.fill, None, 0
    own = sorted(low.items)
    pairs = [(x, y) for i, x in enumerate(own) for y in own[i:] if x != y or low.items[x] > 1]
    for give in [(x,) for x in own] + pairs:
        total = sum(give)
        if total <= room and total > most and len(give) == 1:
            best, most = (give, ()), total
        for back in high.items:
            if most < total - back <= room and back not in give:
                best, most = (give, (back,)), total - back
    return best


def swapped(patterns: list[Pattern], capacity: int) -> list[Pattern]:
    """Local search between underfull bins until no exchange raises the sum of squared fills, or the bins are as few as can be.

    Each exchange moves tokens from the emptier bin to a fuller one, so the sum of squares grows and the search ends.
    """
    total = sum(p.fill * p.bins for p in patterns)
    fewest, now = -(-total // capacity), sum(p.bins for p in patterns)
    done = [p for p in patterns if p.fill == capacity]
    open_ = sorted((p for p in patterns if p.fill < capacity), key=lambda p: p.fill)
    while now > fewest and len(open_) + (open_[0].bins > 1 if open_ else 0) > 1:
        low = open_[0]
        for k in range(len(open_) - 1, -1, -1):
            high = open_[k]
            if (k == 0 and low.bins < 2) or not (exchange := _gain(low, high, capacity)):
                continue
            give, back = exchange
            bins = low.bins // 2 if k == 0 else min(low.bins, high.bins)
            rest = [Pattern(low.items, low.bins - bins * (2 if k == 0 else 1))] + ([] if k == 0 else [Pattern(high.items, high.bins - bins)])
            made = [low.changed(give, back, bins), high.changed(back, give, bins)]
            now -= sum(p.bins for p in made if not p.fill)
            open_ = [p for i, p in enumerate(open_) if i not in (0, k)]
            for p in rest + made:
                if p.bins and p.fill:
                    (done if p.fill == capacity else open_).append(p)
            open_.sort(key=lambda p: p.fill)
            break
        else:
            done.append(open_.pop(0))  # nothing can leave this bin
    return done + open_


def slots(patterns: list[Pattern]) -> np.ndarray:
    """(length, first rank, first sequence, offset) of each place in each pattern, sorted by length and rank."""
    used: dict[int, int] = {}
    rows, sequence = [], 0
    for p in patterns:
        offset = 0
        for length in sorted(p.items, reverse=True):
            for _ in range(p.items[length]):
                rows.append((length, used.get(length, 0), sequence, offset))
                used[length] = used.get(length, 0) + p.bins
                offset += length
        sequence += p.bins
    out = np.array(rows, np.int64).reshape(-1, 4)
    return out[np.lexsort((out[:, 1], out[:, 0]))]


def _dealer(table):
    def run(batches):
        x = table.value
        at = (x[:, 0] << 44) | x[:, 1]
        for batch in batches:
            length, rank = (batch.column(n).to_numpy() for n in ("length", "rank"))
            k = np.searchsorted(at, (length << 44) | rank, "right") - 1
            keep = [batch.column(n) for n in ("id", "piece", "start", "length", "crc32", "ids")]
            yield pa.RecordBatch.from_arrays([*keep, pa.array(x[k, 2] + rank - x[k, 1]), pa.array(x[k, 3])], ["id", "piece", "start", "length", "crc32", "ids", "sequence_id", "offset"])

    return run


def pack(docs: DataFrame, tokenizer: str, capacity: int = 2048, end_id: int = 0, with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, piece, start, length, crc32, ids, sequence_id, offset), one row a piece.

    A document is its token ids and ``end_id``; one longer than ``capacity`` is cut into pieces of that length and a
    rest. ``tokenizer`` is the path of a ``tokenizers`` file, there on all machines. ``ids`` holds the piece's ids as
    little-endian unsigned 32-bit bytes if ``with_ids``, else null. Null or empty text: ``end_id`` alone. Null id: kept.
    Repeated rows are packed each. Other columns are ignored. An empty table gives an empty result.
    """
    if not 0 < capacity < 1 << 19:
        raise ValueError("capacity out of range")
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    schema = "id long, piece int, start long, length long, crc32 long, ids binary"
    pieces = cut_lineage(base.mapInArrow(A.tidy(_pieces(tokenizer, capacity, end_id, with_ids)), schema))
    # ranks within each length: a hot length is dealt over salts, whose counts are summed up first
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("id", "piece", "crc32"), F.lit(A.partitions(spark))).cast("int"))
    counts = cut_lineage(salted.groupBy("length", "salt").agg(F.count(F.lit(1)).alias("n")))
    histogram = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most ``capacity`` rows
    table = spark.sparkContext.broadcast(slots(swapped(best_fit(histogram, capacity), capacity)))
    before = counts.select("length", "salt", (F.sum("n").over(Window.partitionBy("length").orderBy("salt")) - F.col("n")).alias("before"))
    own = F.row_number().over(Window.partitionBy("length", "salt").orderBy("id", "piece", "crc32")) - 1
    ranked = salted.withColumn("own", own).join(before.hint("shuffle_hash"), ["length", "salt"]).withColumn("rank", F.col("own") + F.col("before"))
    return ranked.select("id", "piece", "start", "length", "crc32", "ids", "rank").mapInArrow(_dealer(table), schema + ", sequence_id long, offset long")
