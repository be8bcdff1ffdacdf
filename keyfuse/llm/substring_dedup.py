"""Line and sentence hashing: text that an earlier document already holds is cut out, offsets kept.

Units are sentences inside lines. A long unit (``min_words`` words, or
``min_chars`` characters for scripts without spaces) is hashed after its case
and white space are normalised. Three more kinds of units make shared passages
meet even where they were pasted into running text: a long unit together with
the short ones that follow it, the parts of a sentence between capitalised
words, and the clauses of a very long sentence. A line that is a copy is a run of sentences that are copies.
Last, windows of ``WINDOW`` words, chosen by their own hashes alone, so that two texts that share
``WINDOW + SPREAD - 1`` words in a row always share a window, wherever the run starts and however it is punctuated.

All digests are grouped globally; the earliest occurrence by (id, offset)
stays, and later ones go. What a document repeats of itself is known where it
is read, so one row for each document and digest is grouped, by ids alone.
Grouping is a partial aggregation; only digests that occur in two documents are
joined back, from a written table, so that adaptive execution can split a
digest that very many documents hold.

Defined results: null and empty texts come back as they are, with nothing
removed. Rows that share an id are one document, of one text: they do not
remove from each other, and what one repeats of itself goes from all. Rows
without an id pass unchanged and count nowhere. An empty table gives no rows.
Columns of any name pass through, but for one called as the output,
``removed_spans``, which is replaced.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from keyfuse.llm.columns import fresh
from keyfuse.llm.worker_memory import lean
from keyfuse.plans.workspace import materialize

_ENDS = regex.compile(r"\n|[.!?…]+[\"')\]»”]*(?=\s|$)")
_CAPITALISED = regex.compile(r"\S++(?:\s++(?!\p{Lu})\S*+)*+")  # whole words at a step, not characters
_CLAUSE = regex.compile(r"[^\s,;:]++(?:\s++(?!\p{Lu})[^\s,;:]*+)*+[,;:]?")
_WORD = re.compile(r"\S+")  # white space as str.split sees it
LONG = 24  # a sentence of more words is cut at commas as well
WINDOW, SPREAD = 25, 16  # words in a window; of so many windows in a row the one with the least hash is taken
_ODD = 0x9E3779B97F4A7C15
_POWERS: dict[int, np.ndarray] = {}


def _powers(base: int, n: int) -> np.ndarray:
    """base ** 0..n-1 modulo 2 ** 64."""
    if base not in _POWERS or len(_POWERS[base]) < n:
        _POWERS[base] = np.cumprod(np.append(np.ones(1, np.uint64), np.full(max(n, 1 << 12) - 1, base, np.uint64)))
    return _POWERS[base][:n]


class _Hashes(dict):
    """XXH64 of words, each made once a task; started anew when a million words are held."""

    def __missing__(self, word: str) -> int:
        if len(self) >= 1 << 20:
            self.clear()
        made = self[word] = xxhash.xxh64_intdigest(word)
        return made


_HASHES = _Hashes()


def _forget() -> None:
    _HASHES.clear()


def _places(text: str, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each of the text's words, which are given in lower case."""
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    lead = len(text) - len(text.lstrip())
    if sizes.sum() + len(words) - 1 == len(text.strip()) and len(text.lower()) == len(text):  # one blank between words, no letter that grows
        starts = lead + np.cumsum(sizes + 1) - sizes - 1
        return starts, starts + sizes
    spans = np.array([m.span() for m in _WORD.finditer(text)], np.int64)
    return spans[:, 0], spans[:, 1]


def windows(text: str) -> Iterator[tuple[int, int, bytes]]:
    """``(start, end, normalised bytes)`` of the chosen windows. One that comes again before ``2 * WINDOW`` words have passed is a text that repeats itself: only its first counts."""
    words = text.lower().split()
    n = len(words) - WINDOW + 1
    if n < SPREAD:
        return
    each = np.fromiter(map(_HASHES.__getitem__, words), np.uint64, len(words))
    sums = np.append(np.zeros(1, np.uint64), np.cumsum(each * _powers(_ODD, len(words))))
    rolled = (sums[WINDOW:] - sums[:-WINDOW]) * _powers(pow(_ODD, -1, 1 << 64), n)
    mixed = (rolled ^ (rolled >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    mixed ^= mixed >> np.uint64(32)
    least = np.lib.stride_tricks.sliding_window_view(mixed, SPREAD).argmin(axis=1)
    chosen = least + np.arange(len(least))
    chosen = chosen[np.append(True, chosen[1:] != chosen[:-1])]  # they ascend
    starts, stops = _places(text, words)
    seen: dict[bytes, int] = {}
    for at, start, stop in zip(chosen.tolist(), starts[chosen].tolist(), stops[chosen + WINDOW - 1].tolist()):
        plain = " ".join(words[at : at + WINDOW]).encode()
        before, seen[plain] = seen.get(plain), at
        if before is None or at - before >= 2 * WINDOW:
            yield start, stop, plain


def sentences(text: str) -> list[tuple[int, int]]:
    """Start and end of each sentence, white space around it left out."""
    out, at = [], 0
    for m in _ENDS.finditer(text):
        piece = text[at : m.end()]
        if not piece.isspace():
            lead = len(piece) - len(piece.lstrip())
            out.append((at + lead, at + len(piece.rstrip())))
        at = m.end()
    if at < len(text) and not (piece := text[at:]).isspace():
        out.append((at + len(piece) - len(piece.lstrip()), at + len(piece.rstrip())))
    return out


def units(text: str, min_words: int = 8, min_chars: int = 48) -> Iterator[tuple[int, int, bytes]]:
    """``(start, end, normalised bytes)`` of each hashed unit."""
    open_start, merged, grown = None, [], 0
    for start, end in sentences(text):
        raw = text[start:end]
        words = raw.lower().split()
        plain = " ".join(words).encode()
        if len(words) >= min_words or end - start >= min_chars:
            if grown:
                yield open_start, grown, b" ".join(merged)
            yield start, end, plain
            open_start, merged, grown = start, [plain], 0
            for m in (_CLAUSE if len(words) > LONG else _CAPITALISED).finditer(raw):
                part = m.group().lower().split()
                if min_words <= len(part) < len(words):
                    yield start + m.start(), start + m.start() + len(m.group().rstrip()), " ".join(part).encode()
        elif open_start is not None:
            merged.append(plain)
            grown = end
    if grown:
        yield open_start, grown, b" ".join(merged)
    yield from windows(text)


def _unit_rows(min_words: int, min_chars: int):
    names = ["id", "start", "stop", "again", "d1", "d2"]
    kinds = [pa.int64(), pa.int32(), pa.int32(), pa.bool_(), pa.int64(), pa.int64()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        digest = xxhash.xxh3_128_digest
        for batch in batches:
            held = [], [], [], [], []
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                first: dict[bytes, int] = {}
                for start, stop, plain in units(text.as_py(), min_words, min_chars):
                    made = digest(plain)
                    where = first.setdefault(made, start)
                    for column, value in zip(held, (key, start, stop, where != start, made)):
                        column.append(value)
                if len(held[0]) >= 1 << 17:
                    yield rows(*held)
                    held = [], [], [], [], []
            yield rows(*held)

    def rows(ids, starts, stops, again, digests):
        halves = np.frombuffer(b"".join(digests), np.int64).reshape(-1, 2)
        cols = [ids, starts, stops, again, np.ascontiguousarray(halves[:, 0]), np.ascontiguousarray(halves[:, 1])]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names)

    return lean(run, _forget)


def cut(text: str, spans: list[tuple[int, int]]) -> tuple[str, list[tuple[int, int]]]:
    """The text without the spans, and the spans as removed: merged, with the blanks or the line break that they leave over."""
    merged: list[list[int]] = []
    for start, stop in sorted(spans):
        while stop < len(text) and text[stop] in " \t":
            stop += 1
        if merged and start <= merged[-1][1]:
            merged[-1][1] = max(stop, merged[-1][1])
        else:
            merged.append([start, stop])
    for span in merged:
        if (span[0] == 0 or text[span[0] - 1] == "\n") and text[span[1] : span[1] + 1] == "\n":
            span[1] += 1
    kept, at = [], 0
    for start, stop in merged:
        kept.append(text[at:start])
        at = max(at, stop)
    return "".join([*kept, text[at:]]), [tuple(s) for s in merged]


def repeated_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = 8, min_chars: int = 48) -> DataFrame:
    """``(id, spans)`` of the documents that repeat earlier text; spans are original character offsets."""
    narrow = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).filter("id is not null and text <> ''")
    found = materialize(narrow.mapInArrow(_unit_rows(min_words, min_chars), "id long, start int, stop int, again boolean, d1 long, d2 long"), "units")
    span = F.shiftleft(F.col("start").cast("long"), 32).bitwiseOR(F.col("stop").cast("long")).alias("span")  # one field in the shuffle
    once = found.filter("not again").select("id", span, "d1", "d2")
    grouped = once.groupBy("d1", "d2").agg(F.min("id").alias("first_id"), F.max("id").alias("last_id"))
    twice = materialize(grouped.filter("first_id <> last_id").drop("last_id"), "repeated")
    later = once.join(twice, ["d1", "d2"]).filter("id <> first_id").select("id", "span").unionByName(found.filter("again").select("id", span))

    def place(x):
        return F.struct(F.shiftright(x, 32).cast("int").alias("start"), x.bitwiseAND(F.lit((1 << 32) - 1)).cast("int").alias("stop"))

    return materialize(later.groupBy("id").agg(F.collect_set("span").alias("spans")).select("id", F.transform("spans", place).alias("spans")), "spans")


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = 8, min_chars: int = 48) -> DataFrame:
    """``docs`` with repeated text cut out of ``text_col``, plus ``removed_spans`` (array of start, stop in the original text; a column of that name is replaced)."""
    spans = repeated_spans(docs, id_col, text_col, min_words, min_chars)
    docs = docs.drop("removed_spans")
    key, marks = fresh(docs, "_key"), fresh(docs, "_spans")
    spans = spans.select(F.col("id").alias(key), F.col("spans").alias(marks))
    joined = docs.join(spans, docs[id_col].cast("long") == spans[key], "left").drop(key)
    at = joined.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))
        for batch in batches:
            texts, held = batch.column(at), batch.column(batch.num_columns - 1)
            new, out = [], []
            for k in range(batch.num_rows):
                text, mine = texts[k].as_py(), held[k].as_py()
                removed = []
                if text and mine:
                    text, removed = cut(text, [(s["start"], s["stop"]) for s in mine])
                new.append(text)
                out.append([{"start": a, "stop": b} for a, b in removed])
            cols = list(batch.columns)
            cols[at], cols[-1] = pa.array(new, pa.string()), pa.array(out, kind)
            yield pa.RecordBatch.from_arrays(cols, [*batch.schema.names[:-1], "removed_spans"])

    schema = StructType([*joined.drop(marks).schema, *StructType.fromDDL("removed_spans array<struct<start:int,stop:int>>")])
    return joined.mapInArrow(lean(run), schema)
