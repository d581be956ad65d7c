"""The pipeline's stages against plain versions, and what they do with odd rows."""

import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline as P
from mvgraph.llm import kneser_ney as K
from mvgraph.llm.decontaminate import align
from mvgraph.llm.queries import tokenizer_path

WORDS = re.compile("[^\x20\x09-\x0d]+")
#: Column names that stages use inside, and a null row, come along.
SCHEMA = "doc_id long, text string, lang string, n_chars long, kept string, n_lines long, __d long, c long"


def prose(rng, n):
    return " ".join(rng.choices(["the", "cat", "sat", "on", "a", "mat", "and", "saw", "birds", "in", "trees", "while", "rain", "fell"], k=n))


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    rng = random.Random(4)
    line = "A line of more than twenty characters in many documents"
    item = "which of these seven ancient rivers runs north through the old stone city towards the cold sea"
    texts = [prose(rng, rng.randrange(40, 90)) for _ in range(80)]
    texts[3] = texts[2] + " end"
    texts[5] = texts[4]
    for k in (10, 11, 12, 13):
        texts[k] += "\n" + line.upper() * (k % 2) + line * (1 - k % 2)
    texts[20] = texts[20] + " " + item + " " + texts[20]
    texts += ["zq##x " * 40 + " ".join(f"k{i}y" for i in range(60)), None, ""]
    rows = [(i, t, "en" if i % 9 else None, len(t or ""), "yes", i, -i, 7) for i, t in enumerate(texts)]
    rows += [rows[7], (None, texts[8] + " more", "en", 1, None, None, None, None)]
    d = str(tmp_path_factory.mktemp("tables"))
    docs = spark.createDataFrame(rows, SCHEMA).repartition(3)
    docs.write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in range(0, 60)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, item), (2, None)], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    return d, spark.read.parquet(f"{d}/documents.parquet"), item


def got(df, docs):
    assert df.columns == docs.columns
    return sorted(map(str, df.collect()))


def plain(docs, keep):
    return sorted(str(r) for r in docs.collect() if keep(r))


def test_quality(spark, tables):
    d, docs, _ = tables
    out = P.quality(spark, docs, d)
    gone = {80}
    assert got(out, docs) == plain(docs, lambda r: r.doc_id not in gone)


def test_lines(spark, tables):
    d, docs, _ = tables
    rows = docs.collect()
    key = lambda s: s.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})
    ids = lambda r: -1 if r.doc_id is None else r.doc_id
    held = {}
    for r in rows:
        for x in (r.text or "").split("\n"):
            if len(key(x)) >= 20:
                held.setdefault(key(x), set()).add(ids(r))
    want = []
    for r in rows:
        kept = [x for x in (r.text or "").split("\n") if len(h := held.get(key(x), ())) < 3 or ids(r) == max(h)]
        t = "\n".join(kept)
        want.append(str(r.asDict() | {"text": t, "n_chars": len(t)}))
    out = P.lines(spark, docs, d)
    assert out.columns == docs.columns and sorted(str(r.asDict()) for r in out.collect()) == sorted(want)
    assert sum("a line of more" in w.lower() for w in want) == 1


def test_near_copies(spark, tables):
    d, docs, _ = tables
    rows = {(-1 if r.doc_id is None else r.doc_id, r.text) for r in docs.collect()}

    def shingles(t):
        w = WORDS.findall((t or "").lower())
        return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) > 4 else frozenset([tuple(w)] if w else [])

    sets = {i: shingles(t) for i, t in rows}
    keep = {i for i in sets if not any(j < i and s and 100 * len(s & sets[i]) >= 80 * len(s | sets[i]) for j, s in sets.items())}
    assert 3 not in keep and 5 not in keep and 81 in keep and 82 in keep
    out = P.near_copies(spark, docs, d)
    assert out.columns == docs.columns
    assert sorted(-1 if r.doc_id is None else r.doc_id for r in out.collect()) == sorted(keep)  # the repeated row is there once


def test_decontamination(spark, tables):
    d, docs, item = tables
    cut = lambda t: re.findall(r"\w+", (t or "").lower())

    def score(t):
        n = {w: k for k, w in enumerate(dict.fromkeys(cut(t) + cut(item)))}
        a, b = (np.array([n[w] for w in cut(x)]) for x in (t, item))
        return align(a, b)[0] / (2 * len(b)) if len(a) else 0

    assert got(P.decontamination(spark, docs, d), docs) == plain(docs, lambda r: score(r.text) < 0.5)
    assert not P.decontamination(spark, docs, d).where("doc_id = 20").count()


def test_packing(spark, tables):
    from tokenizers import Tokenizer

    d, docs, _ = tables
    t, seen = Tokenizer.from_file(tokenizer_path()), []
    by = {}
    for r in P.packing(spark, docs, d).collect():
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
        seen.append((-1 if r.doc_id is None else r.doc_id, r.piece, r.start, r.length, r.ids_crc32))
    want = []
    for r in docs.collect():
        ids = np.array([*t.encode(r.text or "", add_special_tokens=False).ids, 0], "<u4")
        want += [(-1 if r.doc_id is None else r.doc_id, k // 2048, k, len(ids[k : k + 2048]), zlib.crc32(ids[k : k + 2048].tobytes())) for k in range(0, len(ids), 2048)]
    assert sorted(seen) == sorted(want)
    for places in by.values():
        places.sort()
        assert [p for p, _ in places] == [sum(n for _, n in places[:i]) for i in range(len(places))] and sum(n for _, n in places) <= 2048


def test_run_is_the_stages_in_a_row(spark, tables):
    d, docs, _ = tables
    want = docs
    for _, stage in P.STAGES:
        want = stage(spark, want, d)
    cut = lambda df: sorted(map(str, df.select("doc_id", "piece", "length", "ids_crc32").collect()))
    assert cut(P.run(spark, d)) == cut(want)


def test_no_documents(spark, tables):
    d, docs, _ = tables
    none = docs.where(F.lit(False))
    for _, stage in P.STAGES:
        assert stage(spark, none, d).count() == 0
    assert K.perplexity(none, spark.range(3)).count() == 0
