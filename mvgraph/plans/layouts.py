"""The storage ladder of a round: single entries, blocks, packed blocks, packed blocks of clustered nodes.

All take a graph whose node ids are dense (``schema.dense_ids``) and give the same result. A block is one row; a kernel
multiplies it with the segment of the vector it meets, and only partial results of block rows are shuffled.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.core.spec import Spec
from mvgraph.core.store import cut_lineage
from mvgraph.functions import codec as C
from mvgraph.plans.planner import BROADCAST_NODES, arcs_of
from mvgraph.sources.schema import Graph

#: fold of a round: (numpy kernel, Spark aggregate, value of an empty cell)
FOLDS = {"sum": (np.add, F.sum, 0.0), "min": (np.minimum, F.min, np.inf), "max": (np.maximum, F.max, -np.inf), "or": (np.bitwise_or, F.bit_or, 0)}
#: Blocks that a kernel holds decoded at a time.
TOGETHER = 512


def _plain_cells(table: pa.RecordBatch) -> tuple[np.ndarray, ...]:
    """Of all blocks of the table in a row: block, row, column and value of each cell."""
    x = table.column("cells")
    at = np.repeat(np.arange(table.num_rows), np.diff(np.asarray(x.offsets)))
    flat = x.flatten()
    return at, *(np.asarray(flat.field(k)) for k in ("r", "c", "x"))


def _packed_cells(codec: str, w: int, table: pa.RecordBatch) -> tuple[np.ndarray, ...]:
    nnz = table.column("nnz").to_numpy()
    p = C.decode_many(table.column("pos").to_pylist(), nnz, codec)
    vals, x = table.column("vals").to_pylist(), np.ones(len(p))
    end = np.cumsum(nnz)
    for i, v in enumerate(vals):
        if v is not None:
            x[end[i] - nnz[i] : end[i]] = np.frombuffer(C.zlib.decompress(v), "<f8")
    return np.repeat(np.arange(table.num_rows), nnz), p // w, p % w, x


def _kernel(cells, w: int, fold: str, values: tuple[str, ...]):
    """Blocks with the segment that each meets, to partial results (id, values) of their rows."""
    ufunc, _, empty = FOLDS[fold]

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, TOGETHER):
                part = batch.slice(i, TOGETHER)
                seg = part.column("seg")
                where = np.repeat(np.arange(part.num_rows), np.diff(np.asarray(seg.offsets)))
                flat = seg.flatten()
                slot = where * w + np.asarray(flat.field("k"))
                columns = [np.asarray(flat.field(n)) for n in values]
                here = np.zeros(part.num_rows * w, bool)
                here[slot] = True
                dense = np.zeros((len(here), len(columns)), columns[0].dtype if len(columns[0]) else float)
                for k, x in enumerate(columns):
                    dense[slot, k] = x
                at, r, c, x = cells(part)
                own = here[at * w + c]
                at, r, c, x = at[own], r[own], c[own], x[own]
                if not len(at):
                    continue
                got = dense[at * w + c]
                if fold == "sum":
                    got = got * x[:, None]
                row = at * w + r  # cells of a block are in the order of their rows
                head = np.flatnonzero(np.diff(row, prepend=-1))
                out = ufunc.reduceat(got, head, axis=0)
                ids = np.asarray(part.column("bi"))[at[head]] * w + r[head]
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), *(pa.array(np.ascontiguousarray(out[:, k])) for k in range(len(values)))], ["id", *values])

    return run


def _block(c: str, w: int):
    """Number of the stretch of w ids that holds an id, negative ones included; in whole numbers throughout."""
    return F.expr(f"({c} - pmod({c}, {w})) div {w}")


class RawLayout:
    """One row an entry: the entries meet the vector by the column's id, the products are summed by row."""

    def __init__(self, g: Graph, place: bool = True):
        n = int(g.edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        # keyed by the receiving side's opposite end: y[src] = sum of weight * x[dst]
        self.entries = cut_lineage(g.edges.select(F.col("src").alias("r"), F.col("dst").alias("id"), "weight").repartition(n, "id")) if place else g.edges.select(F.col("src").alias("r"), F.col("dst").alias("id"), "weight")

    def step(self, v: DataFrame, fold: str = "sum") -> DataFrame:
        """(id, val): row by row, the fold of weight times v (of v alone where the fold is not a sum)."""
        x = F.col("weight") * F.col("val") if fold == "sum" else F.col("val")
        return self.entries.join(v.hint("shuffle_hash"), "id").groupBy(F.col("r").alias("id")).agg(FOLDS[fold][1](x).alias("val"))

    def rows(self) -> DataFrame:
        return self.entries.select(F.col("r").alias("src"), F.col("id").alias("dst"), "weight")


class BlockLayout:
    """One row a nonempty w x w block, dealt by the column of blocks: a round moves segments of the vector, never blocks."""

    codec: str | None = None

    def __init__(self, g: Graph, w: int = 64):
        self.w = w
        n = int(g.edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        cell = F.struct(F.pmod("src", F.lit(w)).cast("int").alias("r"), F.pmod("dst", F.lit(w)).cast("int").alias("c"), F.col("weight").alias("x"))
        e = g.edges.select(_block("src", w).alias("bi"), _block("dst", w).alias("bj"), cell.alias("cell"))
        made = self.stored(e.groupBy("bi", "bj").agg(F.array_sort(F.collect_list("cell")).alias("cells")))  # at most w * w cells each
        self.blocks = cut_lineage(made.repartition(n, "bj"))

    def stored(self, blocks: DataFrame) -> DataFrame:
        return blocks.select("bi", "bj", F.size("cells").alias("nnz"), F.col("cells"))

    def cells(self):
        """The kernel's reader: table of blocks to block, row, column and value of each cell."""
        return _plain_cells

    def step(self, v: DataFrame, fold: str = "sum", values: tuple[str, ...] = ("val",), broadcast: bool = False) -> DataFrame:
        """(id, values): row by row, the fold of the entries' weight times v (of v alone where the fold is not a sum)."""
        w, kinds = self.w, dict(v.dtypes)
        kind = "double" if fold == "sum" else "long" if all(kinds[n] in ("int", "bigint") for n in values) else "double"
        cell = F.struct(F.pmod("id", F.lit(w)).cast("int").alias("k"), *(F.col(n).cast(kind).alias(n) for n in values))
        alive = v.where(F.greatest(*(F.col(n).isNotNull().cast("int") for n in values)) == 1) if len(values) > 1 else v.where(F.col(values[0]).isNotNull())
        segments = alive.groupBy(_block("id", w).alias("bj")).agg(F.collect_list(cell).alias("seg"))  # at most w cells each
        met = self.blocks.join(F.broadcast(segments) if broadcast else segments.hint("shuffle_hash"), "bj")
        parts = met.mapInArrow(_kernel(self.cells(), w, fold, values), f"id long, {', '.join(f'{n} {kind}' for n in values)}")
        return parts.groupBy("id").agg(*(FOLDS[fold][1](n).alias(n) for n in values))

    def rows(self) -> DataFrame:
        """Entries out of the blocks."""
        w, cells = self.w, self.cells()

        def run(batches):
            for batch in batches:
                at, r, c, x = cells(batch)
                bi, bj = (np.asarray(batch.column(k))[at] for k in ("bi", "bj"))
                yield pa.RecordBatch.from_arrays([pa.array(bi * w + r), pa.array(bj * w + c), pa.array(np.asarray(x, float))], ["src", "dst", "weight"])

        return self.blocks.mapInArrow(run, "src long, dst long, weight double")

    def neighbours(self, ids: list[int]) -> DataFrame:
        """Entries of some rows; only blocks of those rows are decoded."""
        return self._of([i // self.w for i in ids]).rows().where(F.col("src").isin(ids))

    def _of(self, block_rows: list[int]) -> BlockLayout:
        part = object.__new__(type(self))
        part.__dict__ = self.__dict__ | {"blocks": self.blocks.where(F.col("bi").isin(sorted(set(block_rows))))}
        return part

    def stats(self) -> dict[str, float]:
        """Blocks, entries, density of nonempty blocks, bytes of the encoded blocks and bits an entry (12 bytes a block for its place and count)."""
        size = F.sum(self.size())
        n, nnz, b = self.blocks.agg(F.count(F.lit(1)), F.sum("nnz"), size).first()
        n, nnz, b = n or 0, nnz or 0, (b or 0) + 12 * (n or 0)
        return {"blocks": n, "nnz": nnz, "density": nnz / (n * self.w * self.w) if n else 0.0, "bytes": b, "bits_per_entry": 8 * b / nnz if nnz else 0.0}

    def size(self):
        return F.col("nnz") * 16


class PackedLayout(BlockLayout):
    """Blocks whose positions are compressed; values in a buffer of their own, left out where all are 1."""

    def __init__(self, g: Graph, w: int = 64, codec: str = "gamma"):
        self.codec = codec
        super().__init__(g, w)

    def stored(self, blocks: DataFrame) -> DataFrame:
        w, codec = self.w, self.codec

        def run(batches):
            for batch in batches:
                pos, vals, nnz = [], [], []
                for x in batch.column("cells"):
                    p = np.asarray(x.values.field("r")).astype(np.int64) * w + np.asarray(x.values.field("c"))
                    v = np.asarray(x.values.field("x"))
                    order = np.argsort(p)
                    pos.append(C.encode(p[order], codec))
                    vals.append(None if (v == 1).all() else C.zlib.compress(v[order].astype("<f8").tobytes()))
                    nnz.append(len(p))
                yield pa.RecordBatch.from_arrays([batch.column("bi"), batch.column("bj"), pa.array(nnz, pa.int32()), pa.array(pos, pa.binary()), pa.array(vals, pa.binary())], ["bi", "bj", "nnz", "pos", "vals"])

        return blocks.mapInArrow(run, "bi long, bj long, nnz int, pos binary, vals binary")

    def cells(self):
        return functools.partial(_packed_cells, self.codec, self.w)

    def size(self):
        return F.length("pos") + F.coalesce(F.length("vals"), F.lit(0))


class ClusteredLayout:
    """Packed blocks of permuted nodes; vectors are permuted on the way in and back on the way out."""

    def __init__(self, g: Graph, order: DataFrame, w: int = 64, codec: str = "gamma"):
        self.order = cut_lineage(order.select("id", "new_id"))
        self.inner = PackedLayout(g.permuted(self.order), w, codec)
        self.w = w

    def step(self, v: DataFrame, fold: str = "sum", values: tuple[str, ...] = ("val",), broadcast: bool = False) -> DataFrame:
        near = F.broadcast if broadcast else lambda df: df
        moved = v.join(near(self.order), "id").select(F.col("new_id").alias("id"), *values)
        back = self.order.select(F.col("id").alias("old"), F.col("new_id").alias("id"))
        return self.inner.step(moved, fold, values, broadcast).join(near(back), "id").select(F.col("old").alias("id"), *values)

    def stats(self) -> dict[str, float]:
        return self.inner.stats()


class Blocks:
    """What ``place`` gives for a layout of blocks: the rounds of any method that names its block fold, on any flow.

    A block's rows are receivers and its columns senders. Small states are broadcast, their size counted first; else the
    segments go to their blocks by the blocks' own partitioning.
    """

    def __init__(self, g: Graph, flow: str, weighted: bool, layout: str, w: int):
        arcs = arcs_of(g, flow, weighted).groupBy(F.col("to").alias("src"), F.col("frm").alias("dst")).agg(F.sum("weight").alias("weight"))
        turned = Graph(arcs, g.nodes)
        self.nodes = g.nodes.count()
        if layout == "clustered":
            from mvgraph.plans.ordering import by_shingle

            turned = Graph(cut_lineage(arcs), cut_lineage(g.nodes))
            self.layout = ClusteredLayout(turned, by_shingle(turned), w)
        elif layout == "block":
            self.layout = BlockLayout(turned, w)
        elif layout in ("packed", "gzip"):
            self.layout = PackedLayout(turned, w, "gamma" if layout == "packed" else "gzip")
        else:
            raise ValueError(layout)

    def folded(self, state: DataFrame, spec: Spec) -> DataFrame:
        """(id, new_state): what each node's messages fold to."""
        if spec.block is None or spec.keys:
            raise ValueError(f"{spec.name} has no fold over blocks: use the raw layout")
        fold, sent = spec.block
        kinds = dict(state.dtypes)
        v = state.select("id", *(sent(n).alias(n) for n in spec.state))
        out = self.layout.step(v, fold, spec.state, self.nodes * len(spec.state) <= BROADCAST_NODES)
        return out.select("id", *(F.col(n).cast(kinds[n]).alias(f"new_{n}") for n in spec.state))


def raw_text_bytes(g: Graph) -> int:
    """Bytes of the entries as ``source<TAB>destination<TAB>value`` lines."""
    w = F.when(F.col("weight") == F.floor("weight"), F.col("weight").cast("long").cast("string")).otherwise(F.col("weight").cast("string"))
    return g.edges.agg(F.sum(F.length(F.concat_ws("\t", "src", "dst", w)) + 1)).first()[0] or 0
