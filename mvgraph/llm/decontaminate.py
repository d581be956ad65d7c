"""Benchmark decontamination: rare word n-grams seed candidate passages, Smith-Waterman alignment scores them.

Test items are taken in blocks of a bounded number of seeds; each block is broadcast and meets all documents, so the
benchmark may be of any size. A seed's rarity is the number of documents that hold it, counted over all of them; a rare
one makes a candidate alone, others together. No seed is dropped.
"""

from __future__ import annotations

import re
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.llm import arrays as A

#: Alignment scores of equal words, different words, a word left out.
MATCH, MISMATCH, GAP = 2, -1, -1
#: A seed that so many documents hold at most makes a candidate alone, whatever its rank.
FEW = 100
#: Seeds of one block, up to 57 bytes each: the bound of what is broadcast at a time.
BLOCK_SEEDS = 2_000_000
SCHEMA = "id long, c long, item_id long, score double, start long, end long"
_PUNCTUATION = np.arange(256, dtype=np.uint8)
_PUNCTUATION[[b for b in range(128) if not chr(b).isalnum()]] = 32


#: Letters of scripts that part words by no space: each is a word.
_SOLO = re.compile("([\u0e00-\u0fff\u1000-\u109f\u1780-\u17ff\u2e80-\u2fff\u3040-\u312f\u31f0-\u31ff\u3400-\u4dbf\u4e00-\u9fff\uf900-\ufaff\U00020000-\U000323ff])")


def _plain(t: bytes) -> bytes:
    if t.isascii():
        return t.lower()
    return _SOLO.sub(r" \1 ", unicodedata.normalize("NFC", t.decode().lower())).encode()


def normal_words(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Digests of the words of all texts in a row, and each word's text. Lower case, composed; ASCII punctuation parts words."""
    low = [_plain(t) for t in texts]
    data = _PUNCTUATION[np.frombuffer(b"\n".join(low), np.uint8)]
    begin = np.cumsum([0, *(len(x) + 1 for x in low[:-1])])
    start, _, words = A.word_hashes(data)
    return words, np.searchsorted(begin, start, "right") - 1


def seeds_of(words: np.ndarray, doc: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Digests of all n-grams that lie in one text, whole and with one inner word left open, and where they start."""
    mixed, digests, places = A.mix(words), [], []
    for hole in range(width):
        held = [k for k in range(width + (hole > 0)) if not hole or k != hole]
        n = len(words) - held[-1]
        if n < 1:
            continue
        key = np.full(n, hole, np.uint64)
        for k in held:
            key *= np.uint64(0x9E3779B97F4A7C15)
            key += mixed[k : k + n]
        p = np.flatnonzero(doc[held[-1] :] == doc[:n])
        digests.append(A.mix(key[p]))
        places.append(p)
    if not digests:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return np.concatenate(digests), np.concatenate(places)


class Items:
    """A block of test items: words, and seeds sorted by digest with the item and place of each."""

    def __init__(self, ids: list[int], texts: list[bytes], width: int, least: int, exact: int):
        words, doc = normal_words(texts)
        count = np.bincount(doc, minlength=len(texts))
        self.ids, self.bound, self.words, self.width = np.array(ids, np.int64), np.concatenate(([0], np.cumsum(count))), words, width
        digest, p = seeds_of(words, doc, width)
        keep = count[doc[p]] >= min(exact, least)
        self.least = least
        order = np.argsort(digest[keep], kind="stable")
        self.digest, self.item, self.place = digest[keep][order], doc[p[keep]][order], (p - self.bound[doc[p]])[keep][order]
        self.distinct = np.unique(self.digest)
        self.slots = np.zeros(1 << max(16, len(self.distinct).bit_length() + 4), bool)
        self.slots[self._slot(self.distinct)] = True

    def _slot(self, digest: np.ndarray) -> np.ndarray:
        return (digest & np.uint64(len(self.slots) - 1)).astype(np.int64)

    def likely(self, digest: np.ndarray, p: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Without most of the digests that are no seed, and with all that are."""
        k = np.flatnonzero(self.slots[self._slot(digest)])
        return digest[k], p[k]

    def ranked(self, df: np.ndarray, share: float) -> Items:
        """The same items; ``alone`` tells the seeds that few documents hold, or that are among the rarest ``share`` of an item's seeds that occur."""
        own = df[np.searchsorted(self.distinct, self.digest)]
        order = np.lexsort((self.digest, own, own == 0, self.item))
        item = self.item[order]
        size = np.bincount(item, minlength=len(self.ids))
        found = np.bincount(item, weights=own[order] > 0, minlength=len(self.ids))
        rank = np.arange(len(item)) - np.repeat(np.cumsum(size) - size, size)
        alone = own <= FEW
        alone[order] |= rank < np.ceil(found[item] * share)
        out = object.__new__(Items)
        out.__dict__ = self.__dict__ | {"alone": alone}
        return out

    def hits(self, digest: np.ndarray, p: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(place in the documents, item, place in the item, makes a candidate alone) of every seed that occurs."""
        lo, hi = np.searchsorted(self.digest, digest, "left"), np.searchsorted(self.digest, digest, "right")
        k = np.flatnonzero(hi > lo)
        size = (hi - lo)[k]
        at = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + np.repeat(lo[k], size)
        return np.repeat(p[k], size), self.item[at], self.place[at], self.alone[at]


def align(passage: np.ndarray, item: np.ndarray) -> tuple[int, int]:
    """Best local alignment score, and the passage word where it ends."""
    best, end, ramp = 0, 0, -GAP * np.arange(len(passage) + 1)
    row = np.zeros(len(passage) + 1, np.int64)
    for word in item:
        step = np.maximum(row + GAP, 0)
        step[1:] = np.maximum(step[1:], row[:-1] + np.where(passage == word, MATCH, MISMATCH))
        row = np.maximum.accumulate(step + ramp) - ramp
        k = int(np.argmax(row))
        if row[k] > best:
            best, end = int(row[k]), k
    return best, end


def _document_counts(items):
    def run(batches):
        own = items.value
        df = np.zeros(len(own.distinct) + 1, np.int64)
        for batch in A.small(batches):
            texts = A.texts(batch.column(1))
            for i, j in A.grouped(map(len, texts), 1 << 20):
                words, doc = normal_words(texts[i:j])
                digest, p = own.likely(*seeds_of(words, doc, own.width))
                k = np.searchsorted(own.distinct, digest)
                hit = np.flatnonzero(np.append(own.distinct, np.uint64(0))[k] == digest) if len(own.distinct) else np.zeros(0, np.int64)
                pair = np.unique(doc[p[hit]].astype(np.int64) * len(df) + k[hit])
                df += np.bincount(pair % len(df), minlength=len(df))
        k = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(k), pa.array(df[k])], ["seed", "df"])

    return run


def _aligned(items, hits: int, threshold: float):
    def run(batches):
        own: Items = items.value
        for batch in A.small(batches):
            texts, ids = A.texts(batch.column(1)), batch.column(0).to_pylist()
            for i, j in A.grouped(map(len, texts), 1 << 20):
                words, doc = normal_words(texts[i:j])
                rows = list(_passages(words, doc, *own.hits(*own.likely(*seeds_of(words, doc, own.width))), own, hits, threshold))
                if rows:
                    cols = zip(*((ids[i + d], zlib.crc32(texts[i + d]), None if own.ids[k] == A.NO_ID else int(own.ids[k]), s, a, b) for d, k, s, a, b in rows), strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64()), strict=True)], ["id", "c", "item_id", "score", "start", "end"])

    return run


def _passages(words, doc, p, item, place, alone, own: Items, hits: int, threshold: float) -> Iterator[tuple]:
    """(document, item, share of the full score, first and last word) of each aligned passage, the best of each document and item."""
    if not len(p):
        return
    first = np.searchsorted(doc, np.arange(doc[-1] + 2))
    order = np.lexsort((p - place, item, doc[p]))
    d, item, begin, alone = doc[p][order], item[order], (p - place)[order], alone[order]
    length = own.bound[item + 1] - own.bound[item]
    slack = length // 2 + 4
    # hits of one document and item whose diagonals lie close belong to one passage
    new = A.firsts(d, item)
    new[1:] |= begin[1:] - begin[:-1] > slack[1:]
    head = np.flatnonzero(new)
    size = np.diff(np.append(head, len(new)))
    best: dict[tuple, tuple] = {}
    for h, n, sure in zip(head, size, np.logical_or.reduceat(alone, head), strict=True):
        if not sure and n < min(hits, max(1, length[h] - own.width + 1)):
            continue
        lo = max(int(first[d[h]]), int(begin[h] - slack[h]))
        hi = min(int(first[d[h] + 1]), int(begin[h + n - 1] + length[h] + slack[h]))
        passage, whole = words[lo:hi], own.words[own.bound[item[h]] : own.bound[item[h] + 1]]
        # words that the passage lacks can't match: a bound of the score, most candidates of one seed end here
        near = np.sort(passage)
        if np.count_nonzero(near[np.minimum(np.searchsorted(near, whole), len(near) - 1)] == whole) < threshold * len(whole):
            continue
        score, end = align(passage, whole)
        share = score / (MATCH * int(length[h]))
        key = (int(d[h]), int(item[h]))
        if share >= (threshold if length[h] >= own.least else 1.0) and share > best.get(key, (0.0,))[0]:
            at = lo - int(first[d[h]]) + end
            best[key] = (share, max(0, at - int(length[h])), at)
    for (k, i), (share, a, b) in best.items():
        yield k, i, share, a, b


def contaminated(docs: DataFrame, benchmark: DataFrame, width: int = 3, share: float = 0.75, hits: int = 2, threshold: float = 0.5, least_words: int = 8, exact_words: int = 5, block_seeds: int = BLOCK_SEEDS, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """(id, c, item_id, score, start, end): documents with a passage that aligns with a test item; start and end in words,
    ``c`` a checksum of the text that tells documents of one id apart.

    ``score``: local alignment score by the full score of the item; 1 is a copy, and each word in ten that was
    exchanged costs 0.15. Seeds are ``width`` words in a row, or with one word more between them that may differ. A
    candidate needs ``hits`` seeds on near diagonals, or one that at most ``FEW`` documents hold or that is among the
    ``share`` of the item's seeds in the documents that the fewest hold. Of items under ``least_words`` words
    whole copies alone count, and items under ``exact_words`` words match nothing: they are common phrases. Null or empty texts: no words. Null ids: kept. A null item id is an item. Repeated documents and items: one
    row each. Other columns are ignored. Empty tables give an empty result.
    """
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    found = spark.createDataFrame([], SCHEMA)
    for ids, texts in _blocks(benchmark.select(F.col(item_col).cast("long"), F.col(item_text_col).cast("string")), block_seeds // width):
        items = Items(ids, texts, width, least_words, exact_words)
        counted = base.mapInArrow(_document_counts(spark.sparkContext.broadcast(items)), "seed long, df long").groupBy("seed").agg(F.sum("df").alias("df"))
        df = np.zeros(len(items.distinct), np.int64)
        for r in counted.collect():  # as many rows as the block has seeds at most
            df[r["seed"]] = r["df"]
        rare = spark.sparkContext.broadcast(items.ranked(df, share))
        found = found.unionByName(base.mapInArrow(_aligned(rare, hits, threshold), SCHEMA))
    return found


def _blocks(items: DataFrame, limit: int) -> Iterator[tuple[list, list[bytes]]]:
    """Items in turn, streamed to the driver a partition at a time."""
    ids, texts, words = [], [], 0
    for row in items.toLocalIterator():
        ids.append(row[0] if row[0] is not None else A.NO_ID)
        texts.append((row[1] or "").encode())
        words += len(texts[-1]) // 2 + 1
        if words >= limit:
            yield ids, texts
            ids, texts, words = [], [], 0
    if ids:
        yield ids, texts
