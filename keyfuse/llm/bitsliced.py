"""Exact top-k by inner product over a bit-sliced index.

Attributes are quantised integers. Rows are dealt into tiles; a tile keeps, for
each attribute, one bitmap per bit of its value above the tile's least value.
A query's score is a sum of shifted slices: the bitmaps of all attributes are
gathered by weight and added with carry-save bitmap arithmetic until one bitmap
per weight is left, the slices of the score. The top rows are then read off
from the most significant slice downward; rows still tied at the boundary are
resolved exactly, by id. Attributes that a query weighs negatively use the
complement of their slices, so that all sums are of non-negative numbers.

The index is a written table, made once: of each tile its ids and, of each
attribute, the least value and the bitmaps. Only queries are copied, one to a
tile: tiles and queries are dealt out by tile, a task loads one tile's slices
and lets the tile's queries stream by. Each tile gives at most k rows a query,
whose scores are read off the slices, and a second stage keeps the best k.

Defined results: vectors that are null or hold a null or non-finite component
take no part, nor do rows without an id; an empty table gives no rows. A vector
that is shorter than others counts as zero in the components it lacks. Rows
that share an id are candidates of their own for other queries; none of them
is a candidate for the query with that id, and a repeated query row asks once.
Quantised values and scores are 64-bit: a component beyond 2**63 / scale is taken
as the nearest 64-bit integer, and a score beyond 63 bits wraps. Only the id and
the vector are read, so other columns may have any name.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keyfuse.plans.workspace import materialize


def quantised(df: DataFrame, id_col: str, vector_col: str, scale: int) -> DataFrame:
    """``(id, v)`` of the rows that take part; v are the floors of scale * x."""
    vector = F.col(vector_col).cast("array<double>")
    clean = F.col(id_col).isNotNull() & vector.isNotNull() & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    v = F.transform(vector, lambda x: F.floor(x * scale).cast("long"))
    return df.filter(F.coalesce(clean, F.lit(False))).select(F.col(id_col).cast("long").alias("id"), v.alias("v"))


def slices(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows x attributes -> least value of each attribute and bitmaps [attribute, bit, word]."""
    least = values.min(axis=0)
    shifted = (values - least).astype(np.uint64)
    bits = max(1, int(shifted.max()).bit_length())
    words = -(-len(values) // 64)
    padded = np.zeros((words * 64, values.shape[1]), np.uint64)
    padded[: len(values)] = shifted
    out = np.empty((values.shape[1], bits, words), np.uint64)
    for b in range(bits):
        plane = ((padded >> np.uint64(b)) & np.uint64(1)).astype(np.uint8).T
        out[:, b] = np.packbits(np.ascontiguousarray(plane), axis=1, bitorder="little").view(np.uint64)
    return least, out


def add(bitmaps: dict[int, list[np.ndarray]]) -> list[np.ndarray]:
    """Bitmaps by weight -> the slices of their sum. Three of one weight become one of it and one of the next, many at a time."""
    out, weight = [], 0
    while any(w >= weight for w in bitmaps):
        pile = bitmaps.pop(weight, [])
        stack = np.concatenate(pile) if pile else None
        while stack is not None and len(stack) > 2:
            n = len(stack) // 3
            a, b, c = stack[:n], stack[n : 2 * n], stack[2 * n : 3 * n]
            either = a ^ b
            carry = (a & b) | (c & either)
            bitmaps.setdefault(weight + 1, []).append(carry)
            stack = np.concatenate((either ^ c, stack[3 * n :]))
        if stack is not None and len(stack) == 2:
            bitmaps.setdefault(weight + 1, []).append(stack[:1] & stack[1:])
            stack = stack[:1] ^ stack[1:]
        out.append(stack[0] if stack is not None else None)
        weight += 1
    return out


class Tile:
    """The index of one tile: ids in ascending order, least values, slices and their complements."""

    def __init__(self, ids: np.ndarray, least: np.ndarray, planes: np.ndarray):
        self.ids, self.least, self.planes = ids, least, planes
        self.flipped = ~planes
        self.bits = planes.shape[1]
        tail = np.zeros(planes.shape[2] * 64, np.uint8)
        tail[: len(ids)] = 1
        self.all = np.packbits(tail, bitorder="little").view(np.uint64)

    @classmethod
    def of(cls, ids: np.ndarray, values: np.ndarray) -> Tile:
        order = np.argsort(ids, kind="stable")
        return cls(ids[order], *slices(values[order]))

    def fitted(self, query: np.ndarray) -> np.ndarray:
        """The query in the tile's attributes: zeros where it is shorter; what it has beyond them meets nothing."""
        out = np.zeros(len(self.least), np.int64)
        n = min(len(out), len(query))
        out[:n] = query[:n]
        return out

    def scores(self, query: np.ndarray) -> list[np.ndarray]:
        """Slices of the query's score, up to :meth:`constant`."""
        piles: dict[int, list[np.ndarray]] = {}
        size = np.abs(query)
        for i in range(int(size.max(initial=0)).bit_length()):
            hit = (size >> i) & 1 == 1
            plus, minus = np.flatnonzero(hit & (query > 0)), np.flatnonzero(hit & (query < 0))
            for j in range(self.bits):
                pile = piles.setdefault(i + j, [])
                if len(plus):
                    pile.append(self.planes[plus, j])
                if len(minus):
                    pile.append(self.flipped[minus, j])
        return add(piles)

    def constant(self, query: np.ndarray) -> int:
        """What a score is above the sum of its slices: the least values' share, less what complements add."""
        return int(query @ self.least) + int(query[query < 0].sum()) * ((1 << self.bits) - 1)

    def top(self, query: np.ndarray, own: int, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Positions and scores of the k rows that score highest, ties to the smaller id; rows with the query's own id left out."""
        query = self.fitted(query)
        tied, summed = self.all.copy(), self.scores(query)
        a, b = np.searchsorted(self.ids, own), np.searchsorted(self.ids, own, side="right")
        for at in range(a, b):
            tied[at >> 6] &= ~(np.uint64(1) << np.uint64(at & 63))
        sure, found = np.zeros_like(tied), 0
        for plane in reversed(summed):
            if plane is None:
                continue
            higher = tied & plane
            n = int(np.bitwise_count(higher).sum())
            if found + n <= k:
                sure, found = sure | higher, found + n
                tied = tied & ~plane
                if found == k:
                    tied = np.zeros_like(tied)
                    break
            else:
                tied = higher
        at_sure, at_tied = (np.flatnonzero(np.unpackbits(x.view(np.uint8), bitorder="little")) for x in (sure, tied))
        best = np.concatenate((at_sure, at_tied[: k - found]))  # ids ascend with position: the boundary goes to the smallest
        score = np.full(len(best), self.constant(query), np.int64)
        for weight, plane in enumerate(summed):
            if plane is not None:
                score += ((plane[best >> 6] >> (best & 63).astype(np.uint64)) & np.uint64(1)).astype(np.int64) << weight
        return best, score


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    """Lists of integers as rows, short ones filled up with zeros."""
    lists = column.combine_chunks()
    sizes = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    width = max(1, int(sizes.max(initial=0)))
    out = np.zeros((len(sizes), width), np.int64)
    out[np.arange(width) < sizes[:, None]] = lists.flatten().to_numpy(zero_copy_only=False)
    return out


INDEX = "tile int, attribute int, least long, bits int, planes binary"


def build_index(rows: DataFrame, tile_rows: int = 16384) -> tuple[DataFrame, int]:
    """``(id, v)`` -> the index as rows, of each tile its sorted ids (attribute -1) and each attribute's least value and bitmaps; and the number of tiles."""
    tiles = max(1, -(-rows.count() // tile_rows))

    def make(table: pa.Table) -> pa.Table:
        tile = Tile.of(table["id"].to_numpy(), _matrix(table["v"]))
        n = len(tile.least)
        planes = [tile.ids.astype("<i8").tobytes(), *(p.astype("<u8").tobytes() for p in tile.planes)]
        cols = [np.full(n + 1, table["tile"][0].as_py(), np.int32), np.arange(-1, n, dtype=np.int32), np.append(0, tile.least), np.full(n + 1, tile.bits, np.int32)]
        return pa.table([*map(pa.array, cols), pa.array(planes, pa.binary())], names=["tile", "attribute", "least", "bits", "planes"])

    dealt = rows.withColumn("tile", F.pmod(F.xxhash64("id", "v"), F.lit(tiles)).cast("int"))
    return materialize(dealt.groupBy("tile").applyInArrow(make, INDEX), "index"), tiles


def _search(k: int):
    """Rows of tiles, each followed by its queries -> the k best rows of the tile for each query."""
    names = ["query_id", "id", "score"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tile, open_tile, parts = None, None, []
        for batch in batches:
            found = [], [], []
            places, attributes = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for at, (place, attribute) in enumerate(zip(places, attributes)):
                if place != open_tile:
                    tile, open_tile, parts = None, place, []
                if attribute is not None:
                    parts.append(tuple(batch.column(c)[at].as_py() for c in (2, 3, 4)))
                    continue
                if tile is None and not parts:  # no row was dealt to this tile
                    continue
                if tile is None:
                    least, bits = np.array([p[0] for p in parts[1:]], np.int64), parts[0][1]
                    planes = np.stack([np.frombuffer(p[2], "<u8").reshape(bits, -1) for p in parts[1:]])
                    tile, parts = Tile(np.frombuffer(parts[0][2], "<i8"), least, planes), []
                asked = batch.column(5)[at].as_py()
                best, score = tile.top(np.array(batch.column(6)[at].as_py(), np.int64), asked, k)
                for column, values in zip(found, (np.full(len(best), asked), tile.ids[best], score)):
                    column.append(values)
            cols = [pa.array(np.concatenate(x).astype(np.int64) if x else np.zeros(0, np.int64)) for x in found]
            yield pa.RecordBatch.from_arrays(cols, names)

    return run


def top_k(df: DataFrame, queries: DataFrame, k: int = 20, scale: int = 64, id_col: str = "vec_id", vector_col: str = "embedding", tile_rows: int = 16384) -> DataFrame:
    """For each row of ``queries`` the k rows of ``df`` with the highest integer inner product: ``query_id, rank, id_col, score``."""
    index, tiles = build_index(materialize(quantised(df, id_col, vector_col, scale), "vectors"), tile_rows)
    asked = materialize(quantised(queries, id_col, vector_col, scale).dropDuplicates(["id"]), "queries")
    none = [F.lit(None).cast(t).alias(c) for c, t in (("attribute", "int"), ("least", "long"), ("bits", "int"), ("planes", "binary"))]
    right = asked.withColumn("tile", F.explode(F.sequence(F.lit(0), F.lit(tiles - 1))))
    left = index.select("*", F.lit(None).cast("long").alias("id"), F.lit(None).cast("array<long>").alias("v"))
    both = left.unionByName(right.select("tile", *none, "id", "v"))
    dealt = both.repartition("tile").sortWithinPartitions("tile", F.col("attribute").asc_nulls_last())
    partial = dealt.mapInArrow(_search(k), "query_id long, id long, score long")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "id")
    return partial.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query_id", "rank", F.col("id").alias(id_col), "score")
