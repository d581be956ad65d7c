"""Near-duplicate documents by b-bit MinHash: candidates from bands, estimates from packed low bits, links from full sets.

Documents with equal shingle sets form a *class* from the start; only classes are compared. Per class: 64-bit band keys
and the low bits of all minima. A bucket of a band is never expanded into its pairs: first each member meets the
bucket's least member only (a task's members their least one, and those each other's), links are confirmed on the full
sets, and components formed. What is left are members of one bucket in different components. Of those, pairs whose
estimate is near the threshold or above are confirmed in blocks: packed lists of pairs, and one copy of each set for all
the pairs that a block has with it. After that every pair that shares a bucket is linked, or known not to be, or in one
component. No task gets a whole bucket, however large: stars are drawn where the members lie, and a crowded bucket's
members of the largest component are shared out, while the others go to each share.
"""

from __future__ import annotations

import zlib
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.operators.contraction import contract
from mvgraph.core.store import cut_lineage
from mvgraph.llm import arrays as A
from mvgraph.llm.skew import lookup

#: At a similarity of 0.8, (1 - 0.8**ROWS)**BANDS = 3e-6 of the pairs share no band.
BANDS, ROWS, BITS = 32, 5, 4
#: Standard deviations below the threshold down to which an estimate sends a pair to confirmation.
SLACK = 5.0
#: Members that share one copy of the centre's set while links are confirmed.
SHARE = 64
#: Members from which a bucket may be shared by several tasks; it is if they are more than a task's part of all classes, too.
CROWD = 256
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_POPCOUNT = np.array([bin(i).count("1") for i in range(256)], np.uint8)


def shingle_sets(group: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle digests of the documents in a row, and where each document's begin (one bound more than documents)."""
    data = _LOWER[np.frombuffer(b"\n".join(group), np.uint8)]
    begin = np.cumsum([0, *(len(x) + 1 for x in group[:-1])])
    start, _, words = A.word_hashes(data)
    doc = np.searchsorted(begin, start, "right") - 1
    count = np.bincount(doc, minlength=len(group))
    first = np.cumsum(count) - count
    size = np.minimum(count, width)  # a shorter text is one shingle
    n = np.where(count, count - size + 1, 0)
    own = np.repeat(np.arange(len(group)), n)
    at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + first[own]
    x = A.Digest(A.mix(words)).span(at, at + size[own])
    order = np.lexsort((x, own))
    x, own = x[order], own[order]
    new = A.firsts(x, own)
    x, own = x[new], own[new]
    return x, np.searchsorted(own, np.arange(len(group) + 1))


def minima(x: np.ndarray, bound: np.ndarray, k: int) -> np.ndarray:
    """k 32-bit minima of each nonempty set, one row a set."""
    rng = np.random.default_rng(11)
    a, b = (rng.integers(0, 2**32, k, dtype=np.uint32) | np.uint32(1) for _ in range(2))
    low, start = (x >> np.uint64(32)).astype(np.uint32), bound[:-1]
    out = np.empty((len(start), k), np.uint32)
    for j in range(k):
        y = low * a[j]
        y ^= y >> np.uint32(15)
        y *= b[j]
        out[:, j] = np.minimum.reduceat(y, start)
    return out


def packed_bits(m: np.ndarray, bits: int) -> np.ndarray:
    """Low bits of each row's minima, packed; one row of bytes a set."""
    spread = (m[:, :, None] >> np.arange(bits, dtype=np.uint32)) & np.uint32(1)
    return np.packbits(spread.transpose(0, 2, 1).reshape(len(m), -1).astype(np.uint8), axis=1)


def estimate(a: np.ndarray, b: np.ndarray, k: int, bits: int) -> np.ndarray:
    """Similarity from packed low bits: the share of minima that agree in all bits, less what agrees by chance."""
    differ = (a ^ b).reshape(*a.shape[:-1], bits, -1)  # k must be a multiple of 8
    same = k - _POPCOUNT[np.bitwise_or.reduce(differ, axis=-2)].sum(-1, dtype=np.int64)
    chance = 0.5**bits
    return (same / k - chance) / (1 - chance)


def _sketch(width: int, bands: int, rows: int, bits: int):
    salt = np.arange(bands, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)

    def run(batches):
        for batch in A.small(batches):
            texts, doc = A.texts(batch.column(1)), batch.column(0)
            for i, j in A.grouped(map(len, texts), 1 << 20):
                group = texts[i:j]
                x, bound = shingle_sets(group, width)
                size = np.diff(bound)
                some = np.flatnonzero(size)
                s1, s2 = np.zeros(len(group), np.int64), np.zeros(len(group), np.int64)
                keys, sigs = [None] * len(group), [None] * len(group)
                if len(some):
                    start = bound[:-1][some]
                    s1[some] = A.mix(np.add.reduceat(A.mix(x), start) + size[some].astype(np.uint64)).view(np.int64)
                    s2[some] = np.add.reduceat(A.mix(x ^ np.uint64(0xA24BAED4963EE407)), start).view(np.int64)
                    m = minima(x, np.append(start, len(x)), bands * rows)
                    word = m.reshape(len(some), bands, rows).astype(np.uint64)
                    key = np.zeros((len(some), bands), np.uint64) + salt
                    for r in range(rows):
                        key = A.mix(key * np.uint64(0xD6E8FEB86659FD93) + word[:, :, r])
                    for k, a, b in zip(some, key, packed_bits(m, bits), strict=True):
                        keys[k], sigs[k] = a.tobytes(), b.tobytes()
                yield pa.RecordBatch.from_arrays(
                    [doc[i:j], pa.array([zlib.crc32(t) for t in group], pa.int64()), pa.array(size, pa.int64()), pa.array(s1), pa.array(s2), pa.array(keys, pa.binary()), pa.array(sigs, pa.binary())],
                    ["id", "c", "n", "s1", "s2", "bands", "sig"],
                )

    return run


_MEMBER = np.dtype([("b", "<u8"), ("v", "<i8"), ("m", "<i8")])
_STAR = "part int, payload binary, bucket long, members long, a long, b long, share int"
_COLUMNS = ("part", "payload", "bucket", "members", "a", "b", "share")
_TYPES = (pa.int32(), pa.binary(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32())


def _rows(**given) -> pa.RecordBatch:
    n = len(next(iter(given.values())))
    return pa.RecordBatch.from_arrays([pa.array(given[c], t) if c in given else pa.nulls(n, t) for c, t in zip(_COLUMNS, _TYPES, strict=True)], list(_COLUMNS))


def _star_rows(x: np.ndarray, head: np.ndarray, size: np.ndarray):
    """(least, other, share) of each bucket; a centre's members share copies of its set, by which no centre is a hot key."""
    place = np.arange(len(x)) - np.repeat(head, size)
    centre, other = np.repeat(x["v"][head], size), np.flatnonzero(place > 0)
    for i in range(0, len(other), 50_000):
        k = other[i : i + 50_000]
        yield _rows(a=centre[k], b=x["v"][k], share=place[k] // SHARE)


def _buckets(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Members sorted by bucket, places of the least ones, and the buckets' sizes."""
    x = x[np.lexsort((x["v"], x["b"]))]
    head = np.flatnonzero(A.firsts(x["b"]))
    return x, head, np.diff(np.append(head, len(x)))


def _send_bands(n: int):
    """Stars of a task's own members of each bucket; the least of them, with their number, goes on to the bucket."""

    def send(parts):
        x, head, size = _buckets(np.concatenate(parts))
        yield from _star_rows(x, head, size)
        x = x[head]
        x["m"] = size
        for target, payload in A.deal(x, A.dealt(x["b"], n)):
            yield _rows(part=[target], payload=[payload])

    def run(batches):
        parts, total = [], 0
        for batch in batches:
            for i in range(0, batch.num_rows, 20_000):
                part = batch.slice(i, 20_000)
                keys = np.frombuffer(b"".join(part.column(1).to_pylist()), "<u8")
                x = np.zeros(len(keys), _MEMBER)
                x["b"], x["v"] = keys, np.repeat(part.column(0).to_numpy(), len(keys) // max(1, part.num_rows))
                parts.append(x)
                total += len(x)
                if total > 500_000:
                    yield from send(parts)
                    parts, total = [], 0
        if total:
            yield from send(parts)

    return run


def _stars(crowd: int):
    """Stars of the buckets' task members, rows that stand already, and the buckets of more than ``crowd`` members with their number."""

    def run(batches):
        own = []
        for batch in batches:
            done = batch.filter(batch.column(0).is_null())
            if done.num_rows:
                yield done
            own += batch.column(1).drop_null().to_pylist()
        if not own:
            return
        x, head, size = _buckets(A.unpack(own, _MEMBER))
        yield from _star_rows(x, head, size)
        members = np.add.reduceat(x["m"], head)
        hot = np.flatnonzero(members > crowd)
        if len(hot):
            yield _rows(bucket=x["b"][head[hot]].view(np.int64), members=members[hot])

    return run


def _close(k: int, bits: int, threshold: float):
    def run(batches):
        for batch in batches:
            a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(batch.num_rows, -1) for c in ("sa", "sb"))
            yield batch.select(["a", "b", "share"]).filter(pa.array(estimate(a, b, k, bits) >= threshold)) if batch.num_rows else batch.select(["a", "b", "share"])

    return run


def _send_rest(n: int, width: int, crowded, crowd: int, giant: int):
    """Members to the tasks of their buckets. ``crowded`` (broadcast): sorted buckets of more than ``crowd`` members, and
    how many. Such a bucket has shares: members of the component ``giant`` go to one, all others to each."""
    dtype = np.dtype([("b", "<u8"), ("v", "<i8"), ("g", "<i8"), ("n", "<i8"), ("k", "<u4"), ("s", "u1", (width,))])

    def run(batches):
        hot, members = crowded.value
        for batch in batches:
            for i in range(0, batch.num_rows, 4096):
                part = batch.slice(i, 4096)
                keys = np.frombuffer(b"".join(part.column(1).to_pylist()), "<u8")
                each = len(keys) // max(1, part.num_rows)
                x = np.zeros(len(keys), dtype)
                x["b"], x["v"], x["g"], x["n"] = keys, *(np.repeat(part.column(c).to_numpy(), each) for c in (0, 3, 4))
                x["s"] = np.repeat(np.frombuffer(b"".join(part.column(2).to_pylist()), np.uint8).reshape(-1, width), each, axis=0)
                if len(hot):
                    k = np.minimum(np.searchsorted(hot, x["b"]), len(hot) - 1)
                    shares = np.where(hot[k] == x["b"], -(-members[k] // crowd), 1).astype(np.int64)
                    inner = x["g"] == giant
                    x["k"] = np.where(inner, A.mix(x["v"].astype(np.uint64)) % shares.astype(np.uint64), 0)
                    copies = np.where(inner, 1, shares)
                    at = np.repeat(np.arange(len(x)), copies)
                    nth = np.arange(len(at)) - np.repeat(np.cumsum(copies) - copies, copies)
                    x = x[at]
                    x["k"] += nth.astype(np.uint32)
                for target, payload in A.deal(x, A.dealt(x["b"] + x["k"] * np.uint64(0x9E3779B97F4A7C15), n)):
                    yield pa.RecordBatch.from_arrays([pa.array([target], pa.int32()), pa.array([payload], pa.binary())], ["part", "payload"])

    return run, dtype


_PAIR = np.dtype([("x", "<i8"), ("y", "<i8"), ("g", "<i8")])
#: Pairs of outsiders with one component that a task sends to one block; more are dealt to as many blocks as they fill.
PAIRS = 20_000


def _rest(dtype: np.dtype, k: int, bits: int, least: float, ratio: float, n: int, giant: int, crowded):
    """Pairs of one bucket in different components whose sizes and estimate allow a link, packed; an outsider and a member
    of another component. The largest component's own pairs are never looked at."""

    def send(held):
        x = np.unique(np.concatenate(held))
        name, at, count = np.unique(x["g"], return_inverse=True, return_counts=True)
        spread = np.minimum(-(-count // PAIRS), n).astype(np.uint64)[at]
        part = A.dealt(x["g"].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + A.mix(np.ascontiguousarray(x["x"]).view(np.uint64)) % spread, n)
        for target, payload in A.deal(x, part):
            yield pa.RecordBatch.from_arrays([pa.array([target], pa.int32()), pa.array([payload], pa.binary())], ["part", "payload"])

    def run(batches):
        x = A.unpack([p for b in batches for p in b.column(1).to_pylist()], dtype)
        x = x[np.lexsort((x["n"], x["k"], x["b"]))]
        head, held, total = np.flatnonzero(A.firsts(x["b"], x["k"])), [], 0
        shared = np.isin(x["b"][head], crowded.value[0])
        for i, j, part in zip(head, np.append(head, len(x))[1:], shared, strict=True):
            group = x[i:j]
            if j - i < 3 - part or (group["g"] == group["g"][0]).all():
                continue
            names, count = np.unique(group["g"], return_counts=True)
            inner = group["g"] == (giant if giant in names else names[np.argmax(count)])
            for member in group[~inner]:
                lo, hi = np.searchsorted(group["n"], (np.ceil(member["n"] * ratio - 1e-9), np.floor(member["n"] / ratio + 1e-9) + 1))
                near = group[int(lo) : int(hi)]
                near = near[near["g"] != member["g"]]
                if len(near):
                    near = near[estimate(near["s"], member["s"][None, :], k, bits) >= least]
                if len(near):
                    pair = np.empty(len(near), _PAIR)
                    pair["x"], pair["y"], pair["g"] = member["v"], near["v"], near["g"]
                    held.append(pair)
                    total += len(pair)
            if total > 2_000_000:
                yield from send(held)
                held, total = [], 0
        if total:
            yield from send(held)

    return run


def _requests():
    """The distinct pairs of a task, and a row for each class whose set it needs."""

    def run(batches):
        x, part = [], None
        for batch in batches:
            if batch.num_rows:
                part = batch.column(0)[0].as_py()
                x += batch.column(1).to_pylist()
        if part is None:
            return
        x = np.unique(A.unpack(x, _PAIR))
        need = np.unique(np.concatenate((x["x"], x["y"])))
        yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([None], pa.int64()), pa.array([x.tobytes()], pa.binary())], ["part", "node", "payload"])
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(need), part, np.int32)), pa.array(need), pa.nulls(len(need), pa.binary())], ["part", "node", "payload"])

    return run


def _confirm_block(percent: int):
    """Of the pairs of a task, those that the full sets confirm; one link of an outsider to a component is enough."""

    def run(batches):
        pairs, nodes, sets = [], [], []
        for batch in batches:
            for node, payload in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                if node is None:
                    pairs.append(payload)
                else:
                    nodes.append(node)
                    sets.append(np.frombuffer(payload, "<u8"))
        x = A.unpack(pairs, _PAIR)
        if not len(x):
            return
        order = np.argsort(nodes)
        nodes, size = np.array(nodes)[order], np.array([len(sets[i]) for i in order])
        tokens = np.unique(np.concatenate([sets[i] for i in order]), return_inverse=True)[1].astype(np.int64)
        bound, mark = np.concatenate(([0], np.cumsum(size))), np.zeros(tokens.max() + 1, np.int64)
        a, b = np.searchsorted(nodes, x["x"]), np.searchsorted(nodes, x["y"])
        head = np.flatnonzero(A.firsts(x["x"]))
        u, v, g = [], [], []
        for i, j in zip(head, np.append(head, len(x))[1:], strict=True):
            own = tokens[bound[a[i]] : bound[a[i] + 1]]
            mark[own] = 1
            for lo in range(i, j, 1024):
                y = b[lo : min(j, lo + 1024)]
                n = size[y]
                at = np.repeat(bound[y] - (np.cumsum(n) - n), n) + np.arange(n.sum())
                common = np.add.reduceat(mark[tokens[at]], np.cumsum(n) - n)
                hit = lo + np.flatnonzero(100 * common >= percent * (len(own) + n - common))
                hit = hit[np.unique(x["g"][hit], return_index=True)[1]]
                u += x["x"][hit].tolist()
                v += x["y"][hit].tolist()
            mark[own] = 0
        if u:
            yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], ["a", "b"])

    return run


def _sets(width: int):
    def run(batches):
        for batch in A.small(batches):
            texts = A.texts(batch.column(1))
            for i, j in A.grouped(map(len, texts), 1 << 20):
                x, bound = shingle_sets(texts[i:j], width)
                yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], pa.array([x[a:b].tobytes() for a, b in zip(bound, bound[1:], strict=False)], pa.binary())], ["node", "set"])

    return run


def _confirm(percent: int):
    def run(batches):
        for batch in batches:
            keep = []
            for p, q in zip(batch.column("xa").to_pylist(), batch.column("xb").to_pylist(), strict=True):
                a, b = np.frombuffer(p, "<u8"), np.frombuffer(q, "<u8")
                both = np.sort(np.concatenate((a, b)), kind="stable")
                common = int((both[1:] == both[:-1]).sum())
                keep.append(100 * common >= percent * (len(a) + len(b) - common))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


def _full_sets(docs: DataFrame, classes: DataFrame, need: DataFrame, width: int, id_col: str, text_col: str) -> DataFrame:
    """(node, set) of the classes in need, out of one member's text each."""
    where = classes.select("node", "__d", "__c").join(need.distinct(), "node")
    base = docs.select(*A.key_of(F.col(id_col), F.col(text_col)), F.col(text_col).alias("text"))
    texts = base.join(where.hint("shuffle_hash"), ["__d", "__c"]).select("node", "text")
    # rows that repeat a document give the same set: one is enough
    return cut_lineage(texts.mapInArrow(A.tidy(_sets(width)), "node long, set binary").groupBy("node").agg(F.first("set").alias("set")))


def _links(docs: DataFrame, classes: DataFrame, pairs: DataFrame, width: int, percent: int, id_col: str, text_col: str) -> DataFrame:
    """Pairs (a, b) of those given with their lineage cut that the full sets confirm. A centre's set is copied once a share, so no centre is a hot key."""
    sets = _full_sets(docs, classes, pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node"))), width, id_col, text_col)
    left = pairs.select("a", "share").distinct().join(sets.select(F.col("node").alias("a"), F.col("set").alias("xa")), "a")
    right = pairs.join(sets.select(F.col("node").alias("b"), F.col("set").alias("xb")), "b")
    return cut_lineage(right.join(left, ["a", "share"]).select("a", "b", "xa", "xb").mapInArrow(_confirm(percent), "a long, b long"))


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, bands: int = BANDS, rows: int = ROWS, bits: int = BITS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, c, n_shingles, component_id, kept), one row a document; ``c`` is a checksum of its text.

    Words are runs without ASCII white space, A-Z in lower case. A set holds the distinct shingles of ``width`` words; a
    shorter text is one shingle; without words (null, empty) the set is empty and linked with nothing. Documents are
    linked if ``percent`` hundredths of the union is common. ``component_id``: least id that links reach. Null id: the
    lowest, and null in the result. Repeated rows: one class, all with its component. Other columns are ignored. An
    empty table gives an empty result.
    """
    if bands * rows % 8:
        raise ValueError("bands * rows must be a multiple of 8")
    spark, k = docs.sparkSession, bands * rows
    n = A.partitions(spark)
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    sketches = cut_lineage(base.mapInArrow(A.tidy(_sketch(width, bands, rows, bits)), "id long, c long, n long, s1 long, s2 long, bands binary, sig binary"))
    full = sketches.where("n > 0").withColumn("__d", F.coalesce("id", F.lit(A.NO_ID)))
    # a class's name is its set's digest; equal sets have equal sketches, so any member's will do
    classes = cut_lineage(full.groupBy(F.col("s1").alias("node"), "s2").agg(F.min(F.struct("__d", "c")).alias("m"), F.count(F.lit(1)).alias("copies"), F.first("n").alias("n"), F.first("bands").alias("bands"), F.first("sig").alias("sig")).select("node", "s2", F.col("m.__d").alias("__d"), F.col("m.c").alias("__c"), "copies", "n", "bands", "sig"))
    deviation = (0.01 * percent * (1 - 0.01 * percent) / k + 0.5**bits / k) ** 0.5
    least = 0.01 * percent - SLACK * deviation
    crowd = max(CROWD, classes.count() // n)
    drawn = classes.select("node", "bands").mapInArrow(A.tidy(_send_bands(n)), _STAR)
    # rows that stand already have no bucket to go to; they are dealt by their other end
    placed = drawn.withColumn("__to", F.coalesce("part", F.pmod(F.xxhash64("b"), F.lit(n)).cast("int"))).repartitionById(n, "__to").drop("__to")
    drawn = cut_lineage(placed.mapInArrow(_stars(crowd), _STAR))
    hot = drawn.where("bucket IS NOT NULL").select("bucket", "members").collect()  # at most BANDS * n
    hot = np.array([r["bucket"] for r in hot], np.int64).view(np.uint64), np.array([r["members"] for r in hot], np.int64)
    order = np.argsort(hot[0])
    crowded = spark.sparkContext.broadcast((hot[0][order], hot[1][order]))
    stars = cut_lineage(drawn.where("a IS NOT NULL").groupBy("a", "b").agg(F.min("share").alias("share")))
    signed = classes.select("node", "n", "sig")
    hubs = stars.select("a", "share").distinct().join(signed.select(F.col("node").alias("a"), F.col("sig").alias("sa")), "a")
    near = stars.join(signed.select(F.col("node").alias("b"), F.col("sig").alias("sb")), "b").join(hubs, ["a", "share"])
    near = cut_lineage(near.select("a", "b", "share", "sa", "sb").mapInArrow(_close(k, bits, least), "a long, b long, share int"))
    links = _links(docs, classes, near, width, percent, id_col, text_col)
    found = cut_lineage(contract(links, "a", "b"))
    several = stars.select(F.col("a").alias("node")).unionByName(stars.select(F.col("b").alias("node"))).distinct()
    largest = found.groupBy("component").agg(F.count(F.lit(1)).alias("n")).agg(F.max_by("component", F.struct("n", "component")).alias("c")).first()["c"] if len(order) else None
    giant = A.NO_ID if largest is None else largest
    send, dtype = _send_rest(n, k * bits // 8, crowded, crowd, giant)
    rest = classes.join(several, "node").join(found.withColumnRenamed("id", "node"), "node", "left").select("node", "bands", "sig", F.coalesce("component", "node").alias("g"), "n")
    pairs = A.exchange(rest.mapInArrow(A.tidy(send), "part int, payload binary"), n).mapInArrow(_rest(dtype, k, bits, least, 0.01 * percent, n, giant, crowded), "part int, payload binary")
    asked = cut_lineage(A.exchange(pairs, n).mapInArrow(_requests(), "part int, node long, payload binary"))
    if not asked.isEmpty():
        requests = asked.where("node IS NOT NULL").select("part", "node")
        sets = _full_sets(docs, classes, requests.select("node"), width, id_col, text_col)
        given = requests.join(sets, "node").select("part", "node", F.col("set").alias("payload")).unionByName(asked.where("node IS NULL"))
        more = cut_lineage(A.exchange(given, n).mapInArrow(A.tidy(_confirm_block(percent)), "a long, b long"))
        found = cut_lineage(contract(links.unionByName(more), "a", "b"))
    members = classes.select("node", "s2", "__d", "copies").join(found.withColumnRenamed("id", "node"), "node", "left").withColumn("component", F.coalesce("component", "node"))
    members = cut_lineage(members)
    sizes = cut_lineage(members.groupBy("component").agg(F.min("__d").alias("first"), F.count(F.lit(1)).alias("w")))
    named = lookup(members, sizes, ["component"], "w").select(F.col("node").alias("s1"), "s2", "first", "copies")
    out = lookup(sketches.select("id", "c", "n", "s1", "s2"), cut_lineage(named), ["s1", "s2"], "copies")
    own = F.col("id")
    component = F.when(F.col("n") > 0, F.when(F.col("first") != A.NO_ID, F.col("first"))).otherwise(own)
    return out.select("id", "c", F.col("n").alias("n_shingles"), component.alias("component_id"), own.eqNullSafe(component).alias("kept"))
