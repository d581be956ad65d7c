"""Quality by perplexity: an interpolated modified Kneser-Ney model of word pairs of trusted text, limits for each language.

Counts are records dealt to shards by the n-gram itself and summed in each task before they move, so a frequent pair or
word is one record a task. The logarithm of an interpolated probability falls apart into values of the types that a text
holds: one of each word, for its share as a word and its weight as a context, and one more of each pair that was seen in
training. Scoring is therefore one join of the corpus's types with a table of values, summed by document: the most
frequent types, a bounded number, are looked up in each task; a piece of documents sends all others to their shards, and
the shards send back sums. No text moves, and only counts of counts and the frequent types come to the driver.
"""

from __future__ import annotations

import functools
import unicodedata
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage, drop_stored
from mvgraph.llm import arrays as A

#: Words of the same weight as the language's mean, added to each document's: short texts say little.
PRIOR_WORDS = 10.0
#: Bytes of text of one piece of documents, whose types are sent together.
PIECE = 4 << 20
#: What stands before the first word of a text and after its last.
_START, _END = np.uint64(0x5BD1E9955BD1E995), np.uint64(0x2127599BF4325C37)
#: Types whose values are broadcast at most, 12 bytes each; all others are asked for.
FREQUENT = 1 << 20
#: Types of a shard have names of so many bits more than tell them apart while they are scored: an unseen type meets the
#: value of another once in 2**16 times, whatever the size of the model.
SPARE = 16
#: Pairs that a task holds before it sends them.
HELD = 500_000
#: Trusted ids are broadcast up to this number (16 bytes each) and joined by a shuffle beyond; the result is the same.
BROADCAST_IDS = 4_000_000
#: Scored documents that are broadcast, 32 bytes each; more are joined by a shuffle.
BROADCAST_SCORES = 2_000_000
#: Languages whose limits are broadcast; more are joined by a shuffle.
BROADCAST_LANGUAGES = 65_536


def discounts(counts: np.ndarray) -> np.ndarray:
    """Discounts of n-grams seen once, twice, more often, from the counts of counts; index 0 is for unseen ones."""
    return _discounts(*(float((counts == k).sum()) for k in (1, 2, 3, 4)))


def _discounts(n1: float, n2: float, n3: float, n4: float) -> np.ndarray:
    if not (n1 and n2 and n3):
        return np.array([0.0, 0.5, 0.5, 0.5])
    y = n1 / (n1 + 2 * n2)
    return np.clip([0.0, 1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3], [0, 0.05, 0.05, 0.05], [0, 0.95, 1.9, 2.9])


_SOLO = ((0xE00, 0x1000), (0x1000, 0x10A0), (0x1780, 0x1800), (0x2E80, 0x3000), (0x3040, 0x3130), (0x31F0, 0x3200), (0x3400, 0x4DC0), (0x4E00, 0xA000), (0xF900, 0xFB00), (0x20000, 0x32400))


@functools.lru_cache(1)
def _kinds() -> np.ndarray:
    """0: white space; 1: part of a word; 2: a word alone (signs, and letters of scripts that part words by no space)."""
    t = np.full(0x110000, 2, np.uint8)
    for k in range(0x20000):
        ch = chr(k)
        t[k] = 0 if ch.isspace() else 1 if ch.isalnum() or unicodedata.category(ch)[0] == "M" else 2
    for lo, hi in _SOLO:
        t[lo:hi] = 2
    return t


def words_of(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Digests of the words of all texts in a row, lower case and composed, and each text's number of words."""
    low = [unicodedata.normalize("NFC", t.decode("utf-8", "replace").lower()) for t in texts]
    x = np.frombuffer("\n".join(low).encode("utf-32-le", "surrogatepass"), "<u4")
    kind = _kinds()[x]
    before = np.concatenate((np.zeros(1, np.uint8), kind[:-1]))
    start = np.flatnonzero((kind == 2) | ((kind == 1) & (before != 1)))
    stop = np.append(np.flatnonzero((before == 1) & (kind != 1)), len(x))
    end = np.where(kind[start] == 2, start + 1, stop[np.minimum(np.searchsorted(stop, start, "right"), len(stop) - 1)])
    out, i = np.empty(len(start), np.uint64), 0
    while i < len(start):
        j = max(i + 1, int(np.searchsorted(end, start[i] + A.BLOCK, "right")))
        lo = int(start[i])
        out[i:j] = A.Digest(A.mix(x[lo : end[j - 1]] + np.uint32(1))).span(start[i:j] - lo, end[i:j] - lo)
        i = j
    begin = np.cumsum([0, *(len(t) + 1 for t in low)])
    return out, np.diff(np.searchsorted(start, begin))


def pair(u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Key of a sequence whose parts have the keys u and v."""
    return A.mix(u * np.uint64(0x9E3779B97F4A7C15) + v)


def pairs_of(w: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Neighbours (v, w) of all texts, which have ``size`` words, and the text of each; a text of n words has n + 1."""
    doc = np.repeat(np.arange(len(size)), size)
    place = np.arange(len(w)) + doc  # where each word stands if every text before it is one longer
    v, x = np.full(len(w) + len(size), _START), np.full(len(w) + len(size), _END)
    x[place], v[place + 1 if len(w) else place] = w, w
    first = np.cumsum(size + 1) - size - 1
    v[first] = _START
    return v, x, np.repeat(np.arange(len(size)), size + 1)


_TWO = np.dtype([("key", "<u8"), ("v", "<u8"), ("w", "<u8"), ("n", "<i8")])
#: A word: contexts that it continues, its own count as a context, and how many pairs with it as the first are counted 1, 2, more.
_WORD = np.dtype([("key", "<u8"), ("n", "<i8"), ("total", "<i8"), ("n1", "<i8"), ("n2", "<i8"), ("n3", "<i8")])
_ROWS = "kind string, part int, home long, payload binary"


def squeezed(*columns: np.ndarray) -> bytes:
    """Columns of unsigned numbers in as few bytes each as the largest needs, byte by byte, compressed."""
    import zstandard

    parts = [np.array([len(columns)], "<u8").tobytes()]
    for x in columns:
        x = np.ascontiguousarray(x, "<u8")
        width = max(1, (int(x.max()).bit_length() + 7) // 8) if len(x) else 1
        parts += [np.array([len(x), width], "<u8").tobytes(), x.view("u1").reshape(-1, 8)[:, :width].T.tobytes()]
    return zstandard.ZstdCompressor(level=1).compress(b"".join(parts))


def unsqueezed(payload: bytes) -> list[np.ndarray]:
    import zstandard

    data = zstandard.ZstdDecompressor().decompress(payload)
    out, at = [], 8
    for _ in range(int(np.frombuffer(data, "<u8", 1)[0])):
        n, width = map(int, np.frombuffer(data, "<u8", 2, at))
        x = np.zeros((n, 8), np.uint8)
        x[:, :width] = np.frombuffer(data, "u1", n * width, at + 16).reshape(width, n).T
        out.append(x.view("<u8").ravel())
        at += 16 + n * width
    return out


def _steps(sorted_keys: np.ndarray) -> np.ndarray:
    return np.diff(sorted_keys, prepend=sorted_keys.dtype.type(0))


def _sum(x: np.ndarray) -> np.ndarray:
    """One record for each key, sorted; the counts are added up."""
    if not len(x):
        return x
    x = x[np.argsort(x["key"], kind="stable")]
    head = np.flatnonzero(A.firsts(x["key"]))
    out = x[head].copy()
    for f in x.dtype.names:
        if f not in ("key", "v", "w"):
            out[f] = np.add.reduceat(x[f], head)
    return out


def _records(dtype: np.dtype, **fields) -> np.ndarray:
    out = np.zeros(len(next(iter(fields.values()))), dtype)
    for f, x in fields.items():
        out[f] = x
    return out


def _row(kind: str, part: int, home: int, payload: bytes) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([kind]), pa.array([part], pa.int32()), pa.array([home], pa.int64()), pa.array([payload], pa.binary())], ["kind", "part", "home", "payload"])


def _by_shard(shard: np.ndarray):
    """(shard, places of its records) for each shard that has any."""
    order = np.argsort(shard, kind="stable")
    cut = np.flatnonzero(A.firsts(shard[order]))
    for a, b in zip(cut, np.append(cut, len(order))[1:], strict=True):
        yield int(shard[order[a]]), order[a:b]


def _pairs_packed(x: np.ndarray) -> bytes:
    """Pairs as places in their own list of words."""
    words, at = np.unique(np.concatenate((x["v"], x["w"])), return_inverse=True)
    v, w = at[: len(x)], at[len(x) :]
    order = np.lexsort((w, v))
    return squeezed(_steps(words), _steps(v[order].astype(np.uint64)), w[order], x["n"][order])


def _pairs_unpacked(payload: bytes) -> np.ndarray:
    words, v, w, n = unsqueezed(payload)
    words = np.cumsum(words, dtype=np.uint64)
    v, w = words[np.cumsum(v, dtype=np.uint64).astype(np.int64)], words[w.astype(np.int64)]
    return _records(_TWO, key=pair(v, w), v=v, w=w, n=n.view(np.int64))


def _words_packed(x: np.ndarray) -> bytes:
    return squeezed(_steps(x["key"]), *(x[f] for f in _WORD.names[1:]))


def _words_unpacked(payload: bytes) -> np.ndarray:
    key, *counts = unsqueezed(payload)
    return _records(_WORD, key=np.cumsum(key, dtype=np.uint64), **{f: x.view(np.int64) for f, x in zip(_WORD.names[1:], counts, strict=True)})


def _stats(order: int, n: np.ndarray, frequency: np.ndarray) -> pa.RecordBatch:
    """Number of n-grams counted once to four times, more than twice, of all, the sum of their counts; then how many types are of each step of frequency."""
    seen = n[n > 0]
    return _row(f"stats{order}", 0, 0, np.array([*((seen == k).sum() for k in (1, 2, 3, 4)), (seen > 2).sum(), len(seen), seen.sum(), *np.bincount(_step(frequency), minlength=512)], np.int64).tobytes())


def _step(frequency: np.ndarray) -> np.ndarray:
    """Frequencies in eighths of a power of two."""
    return np.minimum(8 * np.log2(np.maximum(frequency, 1).astype(float)), 511).astype(np.int64)


def _count(n: int):
    def send(held):
        for shard, at in _by_shard(A.dealt(held["key"], n)):
            yield _row("two", shard, 0, _pairs_packed(held[at]))

    def run(batches):
        held, parts, total = np.zeros(0, _TWO), [], 0
        for batch in A.small(batches):
            texts = A.texts(batch.column(0))
            for i, j in A.grouped(map(len, texts), A.BLOCK):
                v, x, _ = pairs_of(*words_of(texts[i:j]))
                key, first, count = np.unique(pair(v, x), return_index=True, return_counts=True)
                parts.append(_records(_TWO, key=key, v=v[first], w=x[first], n=count))
                total += len(key)
                if total > HELD // 2:
                    held, parts, total = _sum(np.concatenate([held, *parts])), [], 0
                    if len(held) > HELD:
                        yield from send(held)
                        held = held[:0]
        yield from send(_sum(np.concatenate([held, *parts])))

    return run


def _gathered(batches) -> dict[str, list]:
    found: dict[str, list] = {}
    for batch in batches:
        for kind, part, home, payload in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            found.setdefault(kind, []).append((part, home, payload))
    return found


def _joined(found: dict, kind: str, unpacked, dtype: np.dtype) -> np.ndarray:
    return _sum(np.concatenate([np.zeros(0, dtype), *(unpacked(p) for *_, p in found.get(kind, []))]))


def _pairs(n: int):
    """Whole counts of pairs; what they say of their words goes on to the words' shards, and their words are asked for."""

    def run(batches):
        found = _gathered(batches)
        x = _joined(found, "two", _pairs_unpacked, _TWO)
        if not len(x):
            return
        own = found["two"][0][0]
        yield _stats(2, x["n"], x["n"])
        yield _row("two", own, 0, _pairs_packed(x))
        c = x["n"]
        words = _sum(np.concatenate((_records(_WORD, key=x["v"], total=c, n1=c == 1, n2=c == 2, n3=c > 2), _records(_WORD, key=x["w"], n=np.ones(len(x))))))
        for shard, at in _by_shard(A.dealt(words["key"], n)):
            yield _row("word", shard, own, _words_packed(words[at]))

    return run


def _words(n: int):
    """Whole counts of words, and for each shard of pairs those of its words, in the order in which it named them."""

    def run(batches):
        found = _gathered(batches)
        x = _joined(found, "word", _words_unpacked, _WORD)
        if not len(x):
            return
        own = found["word"][0][0]
        yield _stats(1, x["n"], np.maximum(x["total"], x["n"]))
        yield _row("words", own, 0, _words_packed(x))
        for _, home, payload in found["word"]:
            named = x[np.searchsorted(x["key"], _words_unpacked(payload)["key"])].copy()
            named["total"] = 0
            yield _row("named", home, own, _words_packed(named))

    return run


class Model:
    """Numbers of a trained model that fit on the driver: discounts, and the value of an unknown word."""

    def __init__(self, stats: dict[int, np.ndarray], n: int):
        self.shards = n
        self.d1, self.d2 = (_discounts(*map(float, stats[k][:4])) for k in (1, 2))
        n1, n2, _, _, n3, self.types, self.total = map(float, stats[1][:7])
        left = (self.d1[1] * n1 + self.d1[2] * n2 + self.d1[3] * n3) / self.total if self.total else 1.0
        self.unknown = left / (self.types + 1)  # an unknown word has the share of one more word
        self.default = float(np.log(self.unknown))
        many = np.cumsum((stats[1][7:] + stats[2][7:])[::-1])[::-1]  # types of a step of frequency or above
        self.frequent = int(np.flatnonzero(np.append(many, 0) <= FREQUENT)[0])
        self.short = min(64 - n.bit_length(), int(many[0] // n).bit_length() + SPARE)

    def places(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Shard of each type, and its name there."""
        return A.dealt(key, self.shards), A.mix(key ^ np.uint64(0x6C62272E07BB0142)) >> np.uint64(64 - self.short)

    def share(self, n: np.ndarray) -> np.ndarray:
        """Lower-order probability of a word that continues n contexts."""
        return np.maximum(n - self.d1[np.minimum(n, 3)], 0) / max(self.total, 1) + self.unknown

    def spared(self, x: np.ndarray) -> np.ndarray:
        """What discounting leaves of a context's count."""
        return self.d2[1] * x["n1"] + self.d2[2] * x["n2"] + self.d2[3] * x["n3"]

    def word_values(self, x: np.ndarray) -> np.ndarray:
        """Log of the word's share, and of its weight as a context; the start of a text is a context only."""
        weight = np.where(x["total"] > 0, self.spared(x) / np.maximum(x["total"], 1), 1.0)
        return np.where(x["key"] == _START, 0.0, np.log(self.share(x["n"])) - self.default) + np.log(weight)


def _values(m: Model):
    """(key, value) of all types: rows "table" to their shards, and "frequent" ones apart."""

    def send(key, value, frequency):
        often = _step(frequency) >= m.frequent
        often |= (key == _START) | (key == _END)
        if often.any():
            yield _row("frequent", 0, 0, key[often].tobytes() + value[often].astype("<f4").tobytes())
        shard, short = m.places(key[~often])
        for s, at in _by_shard(shard):
            at = at[np.argsort(short[at])]
            yield _row("table", s, 0, squeezed(_steps(short[at]), value[~often][at].astype("<f4").view("<u4")))

    def run(batches):
        found = _gathered(batches)
        for *_, payload in found.get("words", []):
            x = _words_unpacked(payload)
            yield from send(x["key"], m.word_values(x), np.maximum(x["total"], x["n"]))
        if "two" in found:
            x = _joined(found, "two", _pairs_unpacked, _TWO)
            named = np.concatenate([_words_unpacked(p) for *_, p in found["named"]])
            named = named[np.argsort(named["key"])]
            v, w = (named[np.searchsorted(named["key"], x[f])] for f in ("v", "w"))
            cut = x["n"] - m.d2[np.minimum(x["n"], 3)]
            yield from send(x["key"], np.log1p(cut / (m.spared(v) * m.share(w["n"]))), x["n"])

    return run


def _sums(rows: DataFrame, order: int) -> np.ndarray:
    found = [np.frombuffer(r[0], np.int64) for r in rows.where(F.col("kind") == f"stats{order}").select("payload").collect()]  # 519 numbers a task
    return np.sum(found, axis=0) if found else np.zeros(519, np.int64)


def train(texts: DataFrame) -> tuple[DataFrame, tuple[np.ndarray, np.ndarray], Model]:
    """The table of values (kind, part, home, payload), the frequent types (sorted keys, values), and the model's numbers."""
    n = A.partitions(texts.sparkSession)
    two = cut_lineage(A.exchange(texts.mapInArrow(A.tidy(_count(n)), _ROWS), n).mapInArrow(A.tidy(_pairs(n)), _ROWS))
    one = cut_lineage(A.exchange(two.where("kind = 'word'"), n).mapInArrow(_words(n), _ROWS))
    model = Model({1: _sums(one, 1), 2: _sums(two, 2)}, n)
    known = two.where("kind = 'two'").unionByName(one.where("kind IN ('words', 'named')"))
    values = cut_lineage(A.exchange(known, n).mapInArrow(A.tidy(_values(model)), _ROWS))
    drop_stored(one, two)
    often = [r[0] for r in values.where("kind = 'frequent'").select("payload").collect()]  # about FREQUENT types
    key = np.concatenate([np.zeros(0, "<u8"), *(np.frombuffer(p, "<u8", len(p) // 12) for p in often)])
    value = np.concatenate([np.zeros(0, "<f4"), *(np.frombuffer(p, "<f4", offset=len(p) // 12 * 8) for p in often)])
    order = np.argsort(key)
    return values.where("kind = 'table'"), (key[order], value[order].astype(float)), model


def _looked_up(key: np.ndarray, frequent: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Values of the frequent types among keys, 0 elsewhere; True where there is one."""
    keys, values = frequent
    if not len(keys):
        return np.zeros(len(key)), np.zeros(len(key), bool)
    k = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
    met = keys[k] == key
    return np.where(met, values[k], 0.0), met


def _ask(m: Model, frequent):
    """Rows of each piece: its documents with what is known of them here, and all other types, dealt to their shards with the documents that hold them."""
    n, short, rest = m.shards, np.uint64(m.short), np.uint64((1 << m.short) - 1)

    def send(docs: np.ndarray, parts):
        home = int(A.mix(np.array([(A.mix(docs[0].view(np.uint64)) + A.mix(docs[1].view(np.uint64)) + np.arange(docs.shape[1], dtype=np.uint64)).sum()], np.uint64)).view(np.int64)[0])
        yield _row("home", abs(home) % n, home, docs.tobytes())
        place, doc = (np.concatenate(c) for c in zip(*parts, strict=True))
        parts.clear()
        order = np.argsort(place, kind="stable")
        place, doc = place[order], doc[order]
        del order
        shard = (place >> short).astype(np.int64)
        cut = np.flatnonzero(A.firsts(shard))
        for a, b in zip(cut, np.append(cut, len(place))[1:], strict=True):
            own = place[a:b] & rest
            head = np.flatnonzero(A.firsts(own))
            yield _row("ask", int(shard[a]), home, squeezed(_steps(own[head]), np.diff(np.append(head, b - a)), doc[a:b]))

    def run(batches):
        ends = _looked_up(np.array([_START, _END]), frequent.value)[0].sum()
        docs, parts, count, total = [], [], 0, 0
        for batch in A.small(batches):
            ids, texts = A.ids(batch.column(0)), A.texts(batch.column(1))
            for i, j in A.grouped(map(len, texts), A.BLOCK):
                w, size = words_of(texts[i:j])
                v, x, doc = pairs_of(w, size)
                doc = np.concatenate((np.repeat(np.arange(len(size)), size), doc))
                types, at = np.unique(np.concatenate((w, pair(v, x))), return_inverse=True)
                value, met = _looked_up(types, frequent.value)
                known = (size + 1) * m.default + ends + np.bincount(doc, value[at], len(size))
                check = np.array([zlib.crc32(t) for t in texts[i:j]], np.int64)
                docs.append(np.array([ids[i:j], check, size, known.view(np.int64)], "<i8"))
                shard, name = m.places(types)
                place = (shard.astype(np.uint64) << short) | name
                far = np.flatnonzero(~met[at])
                parts.append((place[at[far]], (doc[far] + count).astype(np.int32)))
                count, total = count + j - i, total + sum(map(len, texts[i:j]))
                if total >= PIECE:
                    yield from send(np.concatenate(docs, axis=1), parts)
                    docs, parts, count, total = [], [], 0, 0
        if docs:
            yield from send(np.concatenate(docs, axis=1), parts)

    return run


def _answer(n: int):
    def run(batches):
        found = _gathered(batches)
        key, value = [np.zeros(0, "<u8")], [np.zeros(0)]
        for *_, payload in found.get("table", []):
            steps, v = unsqueezed(payload)
            key.append(np.cumsum(steps, dtype=np.uint64))
            value.append(v.astype("<u4").view("<f4").astype(float))
        key, value = np.concatenate(key), np.concatenate(value)
        order = np.argsort(key)
        table = key[order], value[order]
        for shard, home, payload in found.get("ask", []):
            steps, times, doc = unsqueezed(payload)
            got, met = _looked_up(np.cumsum(steps, dtype=np.uint64), table)
            times = times.astype(np.int64)
            doc, got = doc.astype(np.int64)[np.repeat(met, times)], np.repeat(got, times)[np.repeat(met, times)]
            if len(doc):
                total = np.bincount(doc, got)
                here = np.unique(doc)
                yield _row("sums", abs(home) % n, home, np.array([shard], "<i8").tobytes() + squeezed(_steps(here.astype(np.uint64)), total[here].astype("<f4").view("<u4")))
        for part, home, payload in found.get("home", []):
            yield _row("home", part, home, payload)

    return run


def _scores(batches):
    found, answers = _gathered(batches), {}
    for _, home, payload in found.get("sums", []):  # pieces alike have answers alike: one of each shard counts
        answers.setdefault(home, {})[payload[:8]] = payload[8:]
    for _, home, payload in found.get("home", []):
        ids, check, size, known = np.frombuffer(payload, "<i8").reshape(4, -1)
        total = known.view(float).copy()
        for shard in sorted(answers.get(home, {})):
            steps, value = unsqueezed(answers[home][shard])
            total[np.cumsum(steps, dtype=np.uint64).astype(np.int64)] += value.astype("<u4").view("<f4")
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(check), pa.array(-total), pa.array(size)], ["__d", "__c", "__nll", "__n"])


def scores(docs: DataFrame, table: DataFrame, frequent: tuple[np.ndarray, np.ndarray], model: Model) -> DataFrame:
    """(__d, __c, __nll, __n): total negative log-probability and words of each document (id, text), one row for rows alike."""
    spark = docs.sparkSession
    n = A.partitions(spark)
    asked = docs.mapInArrow(A.tidy(_ask(model, spark.sparkContext.broadcast(frequent))), _ROWS)
    answers = A.exchange(table.unionByName(asked), n).mapInArrow(A.tidy(_answer(n)), _ROWS)
    out = A.exchange(answers, n).mapInArrow(_scores, "__d long, __c long, __nll double, __n long")
    return out.groupBy("__d", "__c").agg(F.max("__nll").alias("__nll"), F.max("__n").alias("__n"))


def perplexity(docs: DataFrame, trusted: DataFrame, quantile: float = 0.99, margin: float = 1.1, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """All columns of docs with ``nll`` (nats a word), ``perplexity``, ``limit`` and ``kept``.

    ``trusted`` (id): documents of good quality. Four fifths of them, by a hash of the id, train the model; the rest set
    each language's limit, the ``quantile`` of their mean nll (to a 10,000th of their number) times ``margin``;
    languages without any use the overall limit, and without trusted text nothing is rejected. The end of a text counts
    as a word. A document's nll is shrunk by ``PRIOR_WORDS`` words of the mean of its language's held-out texts. Null or
    empty text: no words, kept. Null language: a language of its own. Null id: never trusted. Repeated rows: each judged;
    repeated trusted ids count once. Columns of docs named like a result are replaced; others may have any name. An
    empty table gives an empty result.
    """
    docs = docs.drop("nll", "perplexity", "limit", "kept")
    ids = trusted.select(F.col(trusted.columns[0]).cast("long").alias("id")).where("id IS NOT NULL").distinct()
    ids = A.bounded(cut_lineage(ids), BROADCAST_IDS)
    plain = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"), F.coalesce(F.col(lang_col).cast("string"), F.lit("")).alias("lang"))
    held = F.pmod(F.xxhash64("id"), F.lit(5)) == 0
    good = plain.join(ids, "id", "left_semi")
    table, frequent, model = train(good.where(~held).select("text"))
    judged = cut_lineage(scores(plain.select("id", "text"), table, frequent, model))
    drop_stored(table)
    judged = A.bounded(judged, BROADCAST_SCORES)
    sample = good.where(held).select(*A.key_of(F.col("id"), F.col("text")), "lang").join(judged, ["__d", "__c"]).where("__n > 0")
    sample = cut_lineage(sample.select("lang", "__nll", (F.col("__n") + 1).alias("__n")))
    overall = sample.agg((F.sum("__nll") / F.sum("__n")).alias("m")).first()["m"]
    shrunk = lambda mean: (F.col("__nll") + PRIOR_WORDS * mean) / (F.col("__n") + PRIOR_WORDS)
    limit_of = lambda x: F.percentile_approx(x, F.lit(quantile), F.lit(10_000)) * margin
    means = A.bounded(cut_lineage(sample.groupBy("lang").agg((F.sum("__nll") / F.sum("__n")).alias("__mean"))), BROADCAST_LANGUAGES)
    limits = sample.join(means, "lang").groupBy("lang").agg(F.first("__mean").alias("__mean"), limit_of(shrunk(F.col("__mean"))).alias("__limit"))
    every = sample.agg(limit_of(shrunk(F.lit(overall))).alias("q")).first()["q"] if overall is not None else None
    limits = A.bounded(cut_lineage(limits), BROADCAST_LANGUAGES).withColumnRenamed("lang", "__lang")
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("__row")
    whole = docs.select(*A.key_of(F.col(id_col), F.col(text_col).cast("string")), F.coalesce(F.col(lang_col).cast("string"), F.lit("")).alias("__lang"), row)
    met = whole.join(judged, ["__d", "__c"], "left").join(limits, "__lang", "left").withColumn("__n", F.when(F.col("__n") > 0, F.col("__n") + 1).otherwise(0))
    nll = shrunk(F.coalesce(F.col("__mean"), F.lit(overall if overall is not None else 0.0)))
    limit = F.coalesce(F.col("__limit"), F.lit(every).cast("double"))
    return met.select(*(F.col("__row")[c].alias(c) for c in docs.columns), nll.alias("nll"), F.exp(nll).alias("perplexity"), limit.alias("limit"), F.coalesce((F.col("__n") == 0) | (nll <= limit), F.lit(True)).alias("kept"))
