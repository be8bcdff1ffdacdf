"""Packing of tokenised documents by global best-fit decreasing.

Best-fit decreasing looks at lengths only, so the whole plan follows from a
histogram of at most ``window`` counts, whatever the corpus holds. The driver
lays out that histogram: windows that look alike are one interval of sequence
numbers, and a segment tree over remaining capacities finds the tightest one
that a length fits. Executors then give each piece its place from its length
and its rank among pieces of that length. Ranks are counted inside salted
groups, so a length that a third of all documents share stays spread out.

Texts are tokenised once. A piece's tokens never leave the task (unless
``with_ids``): checksum, length and start are all that the plan needs.

Defined results: a null or empty text is one piece, the end id alone. A row
without an id is packed like any other. Repeated rows are separate documents
and each gets its place. An empty table gives no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from unicodedata import is_normalized

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keyfuse.llm.worker_memory import lean
from keyfuse.plans.workspace import materialize


class _Known(dict):
    """Ids of words, made as they are asked for. Two generations of at most ``limit``: when the young one is full it becomes the old one, from which words that come again are taken over."""

    def __init__(self, make, limit: int):
        super().__init__()
        self.make, self.limit, self.old = make, limit, {}

    def __missing__(self, word: str) -> bytes:
        ids = self.old.get(word)
        if ids is None:
            ids = self.make(word)
        if len(self) >= self.limit:
            self.old = dict(self)
            self.clear()
        self[word] = ids
        return ids


class WordEncoder:
    """Ids of texts as little-endian 32-bit bytes, for tokenizers whose pieces never cross white space.

    A text is cut at ASCII blanks and each word is encoded once. A word in
    plain form is split by the tokenizer's own pattern and each piece goes
    straight to its merge model, so "word", "word," and "Word." share the work;
    a word that normalisation could change in other ways than by case (not
    composed, not printable, with a special token or a capital sigma, whose
    lower case depends on its place) goes through the whole tokenizer. Caches
    hold at most twice ``limit`` words or pieces.
    """

    def __init__(self, path: str, limit: int = 400_000):
        import json

        from tokenizers import Tokenizer

        self.tokenizer, self.limit = Tokenizer.from_file(path), limit
        with open(path, encoding="utf-8") as f:
            made = json.load(f)
        steps = [x["type"] for x in made["normalizer"]["normalizers"]]
        split, byte_level = made["pre_tokenizer"]["pretokenizers"]
        if steps != ["NFC", "Replace", "Lowercase"] or split["type"] != "Split" or byte_level["type"] != "ByteLevel" or byte_level["use_regex"]:
            raise ValueError(f"{path}: not a lower-casing byte-level tokenizer that drops white space")
        self.pieces = regex.compile(split["pattern"]["Regex"]).findall
        self.marks = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
        hidden = [b for b in range(256) if b not in set(shown)]
        self.byte_chars = {**{b: chr(b) for b in shown}, **{b: chr(256 + k) for k, b in enumerate(hidden)}}  # how byte-level models spell bytes
        self.known, self.known_pieces = _Known(self._word, limit), _Known(self._piece, limit)

    def _direct(self, word: str) -> bytes:
        return np.asarray(self.tokenizer.encode(word, add_special_tokens=False).ids, "<u4").tobytes()

    def _piece(self, piece: str) -> bytes:
        spelt = piece if piece.isascii() else piece.encode().decode("latin-1").translate(self.byte_chars)
        return np.asarray([t.id for t in self.tokenizer.model.tokenize(spelt)], "<u4").tobytes()

    def _word(self, word: str) -> bytes:
        low, pieces = word.lower(), self.known_pieces
        if low.isalpha() and low.isascii():
            return pieces[low]
        if low[:-1].isalpha() and low.isascii() and low.isprintable() and low[-1] in ".,":
            return pieces[low[:-1]] + pieces[low[-1]]
        if not word:
            return b""
        if not word.isprintable() or "\u03a3" in word or any(m in word for m in self.marks) or not is_normalized("NFC", word) or not is_normalized("NFC", low):
            return self._direct(word)
        return b"".join([pieces[p] for p in self.pieces(low)])

    def forget(self) -> None:
        """Empty the caches; words are encoded anew when they come again."""
        for held in (self.known, self.known_pieces):
            held.clear()
            held.old = {}

    def encode(self, texts: list[str | None]) -> Iterator[bytes]:
        known = self.known.__getitem__
        for text in texts:
            yield b"".join(map(known, (text or "").replace("\n", " ").replace("\t", " ").replace("\r", " ").split(" ")))


_encoders: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    """The worker's encoder for a vocabulary file; made once a process."""
    if path not in _encoders:
        _encoders[path] = WordEncoder(path)
    return _encoders[path]


def cut_pieces(docs: DataFrame, tokenizer: str, window: int = 2048, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False, keep_words: bool = True) -> DataFrame:
    """Each document's pieces: full windows first, then what is left. Without ``keep_words`` a task that ends leaves no word cache behind in its worker, and the next one makes it anew."""
    tail = np.asarray([end_id], "<u4").tobytes()
    fields = [("id", pa.int64()), ("start", pa.int64()), ("length", pa.int32()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("spread", pa.int32())]
    fields += [("ids", pa.binary())] * with_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, turn = encoder(tokenizer), 0
        for batch in batches:
            rows = []
            for key, ids in zip(batch.column(0).to_pylist(), words.encode(batch.column(1).to_pylist())):
                ids += tail
                n = len(ids) // 4
                for start in range(0, n, window):
                    part = ids[4 * start : 4 * (start + window)]
                    turn += 1
                    rows.append((key, start, len(part) // 4, zlib.crc32(part), n, zlib.crc32(b"%d:%d" % (turn, key or 0)) >> 1, *[part] * with_ids))
            cols = zip(*rows) if rows else [[]] * len(fields)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, (_, k) in zip(cols, fields)], [f for f, _ in fields])

    narrow = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    schema = "id long, start long, length int, ids_crc32 long, doc_tokens long, spread int" + ", ids binary" * with_ids
    return narrow.mapInArrow(lean(run, None if keep_words else lambda: encoder(tokenizer).forget()), schema)


class CapacityTree:
    """Segment tree over capacities 0..size: which smallest capacity at or above x has an open window?"""

    def __init__(self, size: int):
        self.base = 1 << size.bit_length()
        self.any = [False] * (2 * self.base)

    def set(self, capacity: int, present: bool) -> None:
        k = self.base + capacity
        self.any[k] = present
        while k > 1:
            k //= 2
            self.any[k] = self.any[2 * k] or self.any[2 * k + 1]

    def tightest(self, least: int) -> int | None:
        k = self.base + least
        if self.any[k]:
            return least
        while k > 1:
            if k % 2 == 0 and self.any[k + 1]:
                k += 1
                while k < self.base:
                    k = 2 * k if self.any[2 * k] else 2 * k + 1
                return k - self.base
            k //= 2
        return None


def layout(histogram: dict[int, int], window: int) -> list[tuple[int, int, int, int, int]]:
    """Best-fit decreasing over ``{length: count}``.

    Returns rows ``(length, first rank, copies per window, first sequence,
    offset)``: from that rank on, pieces of that length fill windows one after
    the other, so many copies each, until the length's next row begins.
    """
    tree, open_at, rows, sequences = CapacityTree(window), {}, [], 0

    def put(first: int, many: int, capacity: int) -> None:
        if many and capacity:
            open_at.setdefault(capacity, []).append((first, many))
            tree.set(capacity, True)

    for length in sorted(histogram, reverse=True):
        left, rank = histogram[length], 0
        while left:
            capacity = tree.tightest(length)
            if capacity is None:
                capacity, copies = window, window // length
                first, many = sequences, -(-left // copies)
                sequences += many
            else:
                first, many = open_at[capacity].pop()
                if not open_at[capacity]:
                    tree.set(capacity, False)
                copies = capacity // length
            full = min(many, left // copies)
            some = left - full * copies if full < many else 0
            rows.append((length, rank, copies, first, window - capacity))
            put(first, full, capacity - copies * length)
            used = full
            if some:
                put(first + full, 1, capacity - some * length)
                used += 1
            put(first + used, many - used, capacity)
            rank += full * copies + some
            left -= full * copies + some
    return rows


def assign(pieces: DataFrame, window: int = 2048, per_salt: int = 1_000_000, least_salts: int = 256) -> DataFrame:
    """Pieces with ``sequence_id`` and ``offset``; ``pieces`` should be a written table, as it is read three times."""
    total = pieces.count()
    salts = max(least_salts, -(-total // per_salt))
    salted = pieces.withColumn("salt", F.pmod(F.col("spread"), F.lit(salts)))
    counted = materialize(salted.groupBy("length", "salt").agg(F.count("*").alias("many")), "lengths")
    histogram = {r["length"]: r["n"] for r in counted.groupBy("length").agg(F.sum("many").alias("n")).collect()}  # at most `window` rows
    rows = layout(histogram, window)
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    starts = materialize(counted.select("length", "salt", F.coalesce(F.sum("many").over(before), F.lit(0)).alias("before")), "ranks")
    order = Window.partitionBy("length", "salt").orderBy("id", "start", "ids_crc32")
    ranked = salted.withColumn("turn", F.row_number().over(order)).join(starts, ["length", "salt"])
    ranked = ranked.withColumn("rank", F.col("before") + F.col("turn") - 1).drop("salt", "spread", "turn", "before")
    table = np.asarray(sorted(rows), np.int64).reshape(-1, 5)
    at_length, at_rank = ranked.columns.index("length"), ranked.columns.index("rank")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = (table[:, 0] << 48) + table[:, 1]
        for batch in batches:
            length, rank = (batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in (at_length, at_rank))
            row = table[np.searchsorted(keys, (length << 48) + rank, side="right") - 1]
            step = rank - row[:, 1]
            cols = [*batch.columns[:at_rank], pa.array(row[:, 3] + step // row[:, 2]), pa.array(row[:, 4] + step % row[:, 2] * length)]
            yield pa.RecordBatch.from_arrays(cols, [*batch.schema.names[:at_rank], "sequence_id", "offset"])

    schema = ranked.drop("rank").schema.add("sequence_id", "long").add("offset", "long")
    return ranked.mapInArrow(lean(run), schema)


def pack(docs: DataFrame, tokenizer: str, window: int = 2048, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False, keep_words: bool = True) -> DataFrame:
    """One row per piece: its document, place in the document, checksum, sequence and offset there (and token ids if asked)."""
    pieces = materialize(cut_pieces(docs, tokenizer, window, end_id, id_col, text_col, with_ids, keep_words), "pieces")
    placed = assign(pieces, window)
    return placed.select(F.col("id").alias(id_col), "start", F.col("length").cast("long").alias("length"), "ids_crc32", "doc_tokens", "sequence_id", "offset", *["ids"] * with_ids)
