"""Quality by compressibility: zstandard ratios of whole documents and of fixed chunks, within bands that depend on length."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage
from mvgraph.llm import arrays as A

#: (bytes from, least ratio, greatest ratio) of a whole text; ratio = compressed bytes / bytes. Short texts hardly compress.
#: These serve where no text is trusted, or too few of a length.
BANDS = ((0, 0.0, 9.9), (64, 0.45, 1.30), (256, 0.42, 0.98), (1024, 0.36, 0.80), (4096, 0.32, 0.66), (16384, 0.28, 0.62), (65536, 0.22, 0.60))
#: A chunk of this many bytes, its band, and the share of a document's chunks that may be outside. What is left after the
#: last whole chunk is a chunk with the band of its length.
CHUNK, CHUNK_BAND, CHUNK_SHARE = 4096, (0.32, 0.70), 0.25
#: Share of trusted texts of a length that may lie below and above its band, the room left beyond, and how few texts fit none.
TAIL, ROOM, FEW = 0.005, 0.03, 30
_SYMBOLS = np.zeros(256, bool)
_SYMBOLS[list(b"#*$%&|<>")] = True


def repeated_words(words: np.ndarray, doc: np.ndarray, width: int, n_docs: int) -> np.ndarray:
    """Words of each document in windows of ``width`` words that it holds twice or more."""
    out = np.zeros(n_docs, np.int64)
    n = len(words) - width + 1
    if n < 1:
        return out
    p = np.flatnonzero(doc[width - 1 :] == doc[:n])
    digest = A.Digest(A.mix(words)).span(p, p + width)
    order = np.lexsort((digest, doc[p]))
    same = np.zeros(len(p) + 1, bool)
    same[1:-1] = ~A.firsts(digest[order], doc[p][order])[1:]
    twice = p[order[same[:-1] | same[1:]]]
    cover = np.zeros(len(words) + 1, np.int64)
    np.add.at(cover, twice, 1)
    np.add.at(cover, twice + width, -1)
    return np.bincount(doc[np.cumsum(cover[:-1]) > 0], minlength=n_docs)[:n_docs]


def _measured(level: int):
    def run(batches):
        import zstandard

        compress = zstandard.ZstdCompressor(level=level).compress
        for batch in A.small(batches):
            texts, ids = A.texts(batch.column(1)), batch.column(0)
            for a, b in A.grouped(map(len, texts)):
                group = texts[a:b]
                data = np.frombuffer(b"\n".join(group), np.uint8)
                begin = np.cumsum([0, *(len(x) + 1 for x in group[:-1])])
                bounds = np.append(begin, len(data))
                points = np.concatenate(([0], np.cumsum(~A.separators(data) & ((data & 0xC0) != 0x80))))[bounds]
                symbols = np.concatenate(([0], np.cumsum(_SYMBOLS[data])))[bounds]
                start, _, words = A.word_hashes(data)
                doc = np.searchsorted(begin, start, "right") - 1
                repeats = repeated_words(words, doc, 5, len(group))
                lines = [[x for x in t.split(b"\n") if x.strip(b" \t\n\x0b\x0c\r")] for t in group]
                whole = [len(compress(t)) / len(t) if t else 0.0 for t in group]
                chunks = [[len(compress(t[i : i + CHUNK])) / CHUNK for i in range(0, len(t) - CHUNK + 1, CHUNK)] for t in group]
                tails = [t[len(t) - len(t) % CHUNK :] if len(t) > CHUNK else b"" for t in group]
                rest = [len(compress(t)) / len(t) if t else None for t in tails]
                columns = (
                    (np.bincount(doc, minlength=len(group)), pa.int64()), (np.diff(points), pa.int64()), (np.diff(symbols), pa.int64()),
                    ([len(x) - len(set(x)) for x in lines], pa.int64()), (repeats, pa.int64()), ([len(t) for t in group], pa.int64()),
                    (whole, pa.float64()), (chunks, pa.list_(pa.float64())), ([len(t) for t in tails], pa.int64()), (rest, pa.float64()),
                )
                yield pa.RecordBatch.from_arrays([ids[a:b], *(pa.array(v, t) for v, t in columns)], ["id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_bytes", "ratio", "chunk_ratios", "tail_bytes", "tail_ratio"])

    return run


def fitted_bands(measured: DataFrame, trusted: DataFrame, tail: float = TAIL, room: float = ROOM, few: int = FEW) -> tuple[list[tuple[int, float, float]], tuple[float, float] | None]:
    """Bands by length (powers of two), and of whole chunks, that hold all but the tails of the trusted documents' ratios.

    ``measured`` (id, n_bytes, ratio, chunk_ratios), ``trusted`` (id). Lengths with fewer than ``few`` trusted texts, and
    chunks if there are fewer, get none.
    """
    good = measured.join(trusted.select(F.col(trusted.columns[0]).cast("long").alias("id")).distinct(), "id", "left_semi").where("n_bytes > 0")
    ends = lambda c: F.percentile_approx(c, F.array(F.lit(tail), F.lit(1 - tail)), F.lit(10_000)).alias("q")
    by = good.groupBy(F.floor(F.log2("n_bytes")).alias("k")).agg(ends("ratio"), F.count(F.lit(1)).alias("n")).collect()  # a row a power of two
    bands = [(2 ** r["k"], r["q"][0] * (1 - room), r["q"][1] * (1 + room)) for r in by if r["n"] >= few]
    c = good.select(F.explode("chunk_ratios").alias("r")).agg(ends("r"), F.count(F.lit(1)).alias("n")).first()
    return sorted(bands), (c["q"][0] * (1 - room), c["q"][1] * (1 + room)) if c["n"] >= few else None


def _outside(length: str, ratio: str, bands, fitted) -> Column:
    """True where the ratio leaves the band of the length: the fitted one of that power of two, else the given one."""
    out = F.lit(False)
    for least, low, high in sorted(bands):
        out = F.when(F.col(length) >= least, ~F.col(ratio).between(low, high)).otherwise(out)
    for least, low, high in fitted:
        out = F.when((F.col(length) >= least) & (F.col(length) < 2 * least), ~F.col(ratio).between(low, high)).otherwise(out)
    return F.coalesce(out, F.lit(False))


def compression_quality(docs: DataFrame, trusted: DataFrame | None = None, level: int = 3, bands=BANDS, chunk_band=CHUNK_BAND, chunk_share: float = CHUNK_SHARE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts, ratios and verdicts of every document: id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
    n_bytes, ratio, chunk_ratios, tail_bytes, tail_ratio, base_failed, band_failed, chunks_failed, kept.

    ``base_failed``: under ten words, or over a fifth of the words in five-word windows that occur twice in the text.
    ``band_failed``: the whole text's ratio leaves the band of its length, being repetitive or incompressible.
    ``chunks_failed``: more than ``chunk_share`` of the chunks leave theirs. With ``trusted`` (id), documents of good
    quality, the bands are quantiles of their ratios by length. No text is shuffled. Null text: no words, which fails the
    base. Null id: kept. Repeated rows are judged each. Other columns are ignored. An empty table gives an empty result.
    """
    base = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    schema = "id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_bytes long, ratio double, chunk_ratios array<double>, tail_bytes long, tail_ratio double"
    x, fitted = base.mapInArrow(_measured(level), schema), []
    if trusted is not None:
        x = cut_lineage(x)
        fitted, own = fitted_bands(x, trusted)
        chunk_band = own or chunk_band
    outside = F.size(F.filter("chunk_ratios", lambda r: ~r.between(*chunk_band))) + _outside("tail_bytes", "tail_ratio", bands, fitted).cast("int")
    chunks = F.size("chunk_ratios") + (F.col("tail_bytes") > 0).cast("int")
    failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    x = x.select("*", failed.alias("base_failed"), _outside("n_bytes", "ratio", bands, fitted).alias("band_failed"), (outside > chunk_share * chunks).alias("chunks_failed"))
    return x.withColumn("kept", ~(F.col("base_failed") | F.col("band_failed") | F.col("chunks_failed")))
