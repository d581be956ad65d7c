"""Line dedup with built-in functions only: explode, hash, count documents per hash, drop, reassemble by position."""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage
from mvgraph.llm.arrays import bounded, key_of
from mvgraph.llm.skew import lookup

#: Repeated ids that are broadcast, 8 bytes each; more are joined by a shuffle.
BROADCAST_IDS = 4_000_000
_BLANK = " \t\n\x0b\x0c\r"


def line_key(line: Column) -> Column:
    """The line without ASCII white space at its ends, A-Z in lower case."""
    x = F.btrim(line, F.lit(_BLANK))
    # lower() is the faster and means the same where all is ASCII
    return F.when(F.octet_length(x) == F.char_length(x), F.lower(x)).otherwise(F.translate(x, string.ascii_uppercase, string.ascii_lowercase))


def _hashed(rows: DataFrame, min_chars: int, *keep: str) -> DataFrame:
    return rows.where(F.char_length("key") >= min_chars).select(*keep, F.xxhash64("key").alias("h1"), F.xxhash64(F.lit("second"), "key").alias("h2"))


def drop_repeated_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """All columns of docs, the text without repeated lines, and ``n_lines``, ``n_dropped``.

    Keys of ``min_chars`` code points or more that ``min_docs`` documents or more hold lose all their lines but those in
    the document of the largest id. Null or empty text: one empty line. Null id: the lowest. Rows that repeat an id count
    as one document, and all rows of the largest id keep the line. Columns of docs may be named like
    anything but ``n_lines`` and ``n_dropped``; those two are replaced. An empty table gives an empty result.
    """
    docs = docs.drop("n_lines", "n_dropped") if {"n_lines", "n_dropped"} & set(docs.columns) else docs
    base = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(-(2**63))).alias("__d"), F.coalesce(F.col(text_col), F.lit("")).alias("__t"))
    once = base.select("__d", F.explode(F.array_distinct(F.transform(F.split("__t", "\n"), line_key))).alias("key"))
    again = cut_lineage(base.groupBy("__d").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("__d"))
    if not again.isEmpty():  # as a rule ids are unique, and then no line has to meet its like of the same id
        again = bounded(again, BROADCAST_IDS)
        once = once.join(again, "__d", "left_anti").unionByName(once.join(again, "__d", "left_semi").distinct())
    counted = _hashed(once, min_chars, "__d").groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("n"), F.max("__d").alias("last"))
    common = cut_lineage(counted.where(F.col("n") >= min_docs))
    lines = docs.select(*key_of(F.col(id_col), F.col(text_col)), F.posexplode(F.split(F.coalesce(F.col(text_col), F.lit("")), "\n")).alias("pos", "line"))
    placed = _hashed(lines.select("__d", "__c", "pos", line_key(F.col("line")).alias("key")), min_chars, "__d", "__c", "pos")
    dropped = lookup(placed, common, ["h1", "h2"], "n").where(F.col("__d") < F.col("last"))
    dropped = dropped.groupBy("__d", "__c").agg(F.collect_set("pos").alias("__gone"))
    parts = F.split("__t", "\n")
    kept = F.array_except(F.sequence(F.lit(0), F.size(parts) - 1), F.col("__gone"))
    rest = F.when(F.col("__gone").isNull(), F.col("__t")).otherwise(F.array_join(F.transform(kept, lambda i: F.get(parts, i)), "\n"))
    whole = docs.select(*key_of(F.col(id_col), F.col(text_col)), F.coalesce(F.col(text_col), F.lit("")).alias("__t"), F.struct(*(docs[c] for c in docs.columns if c != text_col)).alias("__row"))
    joined = whole.join(dropped.hint("shuffle_hash"), ["__d", "__c"], "left")
    out = [rest.alias(c) if c == text_col else F.col("__row")[c].alias(c) for c in docs.columns]
    return joined.select(*out, F.size(parts).cast("long").alias("n_lines"), F.coalesce(F.size("__gone"), F.lit(0)).cast("long").alias("n_dropped"))


ORACLE = f"""
WITH lines AS (
  SELECT doc_id, i AS pos, string_split(coalesce(text, ''), chr(10))[i] AS line
  FROM documents, unnest(range(1, len(string_split(coalesce(text, ''), chr(10))) + 1)) u(i)),
keyed AS (
  SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), '{string.ascii_uppercase}', '{string.ascii_lowercase}') AS k FROM lines),
common AS (
  SELECT k, max(doc_id) AS last_doc FROM keyed WHERE length(k) >= 20 GROUP BY k HAVING count(DISTINCT doc_id) >= 3),
judged AS (
  SELECT doc_id, pos, line, last_doc IS NOT NULL AND doc_id < last_doc AS gone FROM keyed LEFT JOIN common USING (k))
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM judged GROUP BY doc_id
"""
