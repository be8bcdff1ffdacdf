"""SimHash fingerprints and a binary-trie self-join for near-duplicate documents.

Fingerprints are made in one narrow pass. The join runs over *distinct*
fingerprints, so exact copies cost one key however many there are. By the
pigeonhole rule two fingerprints within ``max_bits`` agree on at least
``n_blocks - max_bits`` of ``n_blocks`` bit blocks; every such choice of blocks
deals the fingerprints out by the chosen bits, and the trie over the remaining
bits is traversed inside each bucket, node pair by node pair. A bucket over
``tile`` fingerprints is cut into chunks whose pairs are separate tiles, so no
task ever holds more than two chunks of a bucket.

Defined results: a null or empty text, and one without a word, has fingerprint
zero and is linked like any other. Repeated rows are copies of each other. A
row with a null id gets its fingerprint and takes the component of its equals;
it never names a component (its component is null if no row with an id links).
An empty table gives no rows. Only the id and the text are read; :func:`keep_one`
returns all columns, whatever their names.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyfuse.llm.columns import fresh
from keyfuse.llm.worker_memory import lean
from keyfuse.operators.closure import connected_components
from keyfuse.plans.workspace import materialize

SMALL = 256  # node pairs of at most so many fingerprint pairs are compared directly
SLICE = 1 << 20  # fingerprint pairs compared, and node pairs expanded, at a time


def fingerprint(text: bytes | None, shingle: int, seed: int = 42) -> int:
    """The 64-bit SimHash of one text: a bit is set if it is in over half the shingle hashes."""
    words = text.lower().split() if text else []
    if not words:
        return 0
    size = min(shingle, len(words))
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = np.concatenate(([0], ends[:-1]))[: len(words) - size + 1].tolist()
    stops = (ends[size - 1 :] - 1).tolist()
    hash64 = xxhash.xxh64_intdigest
    hashes = np.fromiter((hash64(joined[a:b], seed) for a, b in zip(starts, stops)), np.uint64, len(starts))
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)].astype(">u8").view(np.uint8).reshape(-1, 8)
        counts += np.unpackbits(part, axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(counts * 2 > len(hashes)).tobytes(), "big")


def with_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 4) -> DataFrame:
    """``(id, fp)``: fp is the fingerprint's bits as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = np.fromiter((fingerprint(t.as_py(), shingle) for t in batch.column(1)), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(made.view(np.int64))], ["id", "fp"])

    narrow = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("binary").alias("text"))
    return narrow.mapInArrow(lean(run), "id long, fp long")


def _ranges(counts: np.ndarray) -> np.ndarray:
    """0..c-1 for each count, one after the other."""
    return np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)


def _compare(keys, alo, ahi, blo, bhi, budget):
    """All pairs of the node pairs given, as index pairs within the budget."""
    if len(alo) == 0:
        return
    sizes = (ahi - alo) * (bhi - blo)
    cuts = np.unique(np.searchsorted(np.cumsum(sizes), np.arange(0, sizes.sum() + SLICE, SLICE)))
    for a, b in zip(cuts, [*cuts[1:], len(sizes)]):
        n = sizes[a:b]
        if not n.sum():
            continue
        offset, width = _ranges(n), np.repeat(bhi[a:b] - blo[a:b], n)
        i, j = np.repeat(alo[a:b], n) + offset // width, np.repeat(blo[a:b], n) + offset % width
        near = (i < j) & (np.bitwise_count(keys[i] ^ keys[j]) <= budget)
        yield i[near], j[near]


def trie_pairs(keys: np.ndarray, lows: np.ndarray, highs: np.ndarray, top: int, budget: int):
    """Pairs within ``budget`` bits among sorted ``keys[low:high]`` of each bucket; keys agree on their ``top`` first bits.

    A trie node is a range of the sorted keys. The walk starts with each
    bucket's root paired with itself. A pair of nodes has four pairs of
    children: two that agree in the next bit and two that add a differing bit.
    A pair whose differing bits exceed the budget is dropped with all below it.
    """
    none = np.zeros(len(lows), np.int64)
    stack = [(top, lows, highs, lows, highs, none)]
    ones_before: dict[int, np.ndarray] = {}
    while stack:
        depth, alo, ahi, blo, bhi, err = stack.pop()
        same = alo == blo
        keep = (err <= budget) & (ahi > alo) & (bhi > blo) & ~(same & (ahi - alo < 2))
        alo, ahi, blo, bhi, err, same = (x[keep] for x in (alo, ahi, blo, bhi, err, same))
        small = (ahi - alo) * (bhi - blo) <= SMALL if depth < 64 else np.ones(len(alo), bool)
        yield from _compare(keys, alo[small], ahi[small], blo[small], bhi[small], budget)
        alo, ahi, blo, bhi, err, same = (x[~small] for x in (alo, ahi, blo, bhi, err, same))
        if not len(alo):
            continue
        if depth not in ones_before:
            ones_before[depth] = np.concatenate(([0], np.cumsum((keys >> np.uint64(63 - depth)) & np.uint64(1), dtype=np.int64)))
        ones = ones_before[depth]
        amid, bmid = ahi - (ones[ahi] - ones[alo]), bhi - (ones[bhi] - ones[blo])
        apart = ~same
        children = (
            np.concatenate((alo, amid, alo, amid[apart])),
            np.concatenate((amid, ahi, amid, ahi[apart])),
            np.concatenate((blo, bmid, bmid, blo[apart])),
            np.concatenate((bmid, bhi, bhi, bmid[apart])),
            np.concatenate((err, err, err + 1, err[apart] + 1)),
        )
        for at in range(0, len(children[0]), SLICE):
            stack.append((depth + 1, *(x[at : at + SLICE] for x in children)))


def _merge(label: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Label of each element after linking i and j: the least index of its component."""
    while len(i):
        a, b = label[i], label[j]
        if (a == b).all():
            break
        least = np.minimum(a, b)
        np.minimum.at(label, a, least)
        np.minimum.at(label, b, least)
        while (label[label] != label).any():
            label = label[label]
    return label


def _tile_links(combos: list[list[tuple[int, int]]], max_bits: int, batch_rows: int):
    """A function for mapInArrow: rows (combo, tile, node, fp) sorted by tile -> spanning links (left_id, right_id)."""

    def rotated(fp: np.ndarray, combo: int) -> np.ndarray:
        """The bits chosen by ``combo`` first, then the others."""
        chosen = combos[combo]
        out, used = np.zeros_like(fp), 0
        rest = [(s, e) for s, e in _complement(chosen)]
        for s, e in [*chosen, *rest]:
            width = e - s
            out |= ((fp >> np.uint64(64 - e)) & np.uint64((1 << width) - 1)) << np.uint64(64 - used - width)
            used += width
        return out

    def solve(combo, tile, node, fp):
        links = []
        for c in np.unique(combo):
            at = np.flatnonzero(combo == c)
            keys = rotated(fp[at].view(np.uint64), int(c))
            order = np.lexsort((keys, tile[at]))
            at, keys = at[order], keys[order]
            edge = np.flatnonzero(np.concatenate(([True], tile[at][1:] != tile[at][:-1], [True])))
            label = np.arange(len(at))
            top = sum(e - s for s, e in combos[int(c)])
            for i, j in trie_pairs(keys, edge[:-1], edge[1:], top, max_bits):
                label = _merge(label, i, j)
            linked = np.flatnonzero(label != np.arange(len(at)))
            links.append((node[at[linked]], node[at[label[linked]]]))
        left, right = (np.concatenate(x) for x in zip(*links)) if links else (np.zeros(0, np.int64),) * 2
        return pa.RecordBatch.from_arrays([pa.array(left), pa.array(right)], ["left_id", "right_id"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for batch in batches:
            held.append([batch.column(k).to_numpy(zero_copy_only=False) for k in range(4)])
            rows += batch.num_rows
            if rows < batch_rows:
                continue
            combo, tile, node, fp = (np.concatenate(x) for x in zip(*held))
            whole = np.flatnonzero((tile != tile[-1]) | (combo != combo[-1]))
            cut = whole[-1] + 1 if len(whole) else 0  # rows of the last tile wait for the next batch
            if cut:
                yield solve(combo[:cut], tile[:cut], node[:cut], fp[:cut])
            held, rows = [[x[cut:] for x in (combo, tile, node, fp)]], len(tile) - cut
        if rows:
            yield solve(*(np.concatenate(x) for x in zip(*held)))

    return run


def _complement(chosen: list[tuple[int, int]]) -> list[tuple[int, int]]:
    at, out = 0, []
    for s, e in sorted(chosen):
        if at < s:
            out.append((at, s))
        at = e
    return [*out, (at, 64)] if at < 64 else out


def near_links(prints: DataFrame, max_bits: int = 4, n_blocks: int | None = None, tile: int = 16384, batch_rows: int = 1 << 17) -> DataFrame:
    """Distinct ``(family, node, fp)`` -> links ``(left_id, right_id)`` that span every group of fingerprints linked at ``max_bits``.

    Fingerprints of different families (an integer column) are not compared.
    ``n_blocks`` (default ``max_bits + 1``) trades copies of the fingerprints,
    C(n_blocks, max_bits), for smaller buckets; any value gives the same groups.
    """
    n_blocks = n_blocks or max_bits + 1
    if not max_bits < n_blocks <= 64:
        raise ValueError("n_blocks must exceed max_bits and be at most 64")
    edges = [round(64 * k / n_blocks) for k in range(n_blocks + 1)]
    blocks = list(zip(edges, edges[1:]))
    combos = [list(c) for c in combinations(blocks, n_blocks - max_bits)]

    def bucket(combo):
        parts = [F.shiftrightunsigned("fp", 64 - e).bitwiseAND(F.lit((1 << (e - s)) - 1)) for s, e in combo]
        return F.xxhash64(*parts) if len(parts) > 1 else parts[0]

    dealt = prints.select("family", "node", "fp", F.posexplode(F.array(*[bucket(c) for c in combos])).alias("combo", "bucket"))
    heavy = materialize(dealt.groupBy("family", "combo", "bucket").count().filter(F.col("count") > tile), "heavy-buckets")
    pieces = F.ceil(F.coalesce(F.col("count"), F.lit(1)) / F.lit(float(tile))).cast("int")
    chunk = F.pmod(F.xxhash64("fp", F.lit("chunk")), F.col("pieces")).cast("int")
    tiles = F.transform(F.sequence(F.lit(0), F.col("pieces") - 1), lambda x: F.xxhash64("family", "combo", "bucket", F.least(x, F.col("chunk")), F.greatest(x, F.col("chunk"))))
    spread = (
        dealt.join(heavy, ["family", "combo", "bucket"], "left")
        .withColumn("pieces", pieces)
        .withColumn("chunk", chunk)
        .select("combo", F.explode(tiles).alias("tile"), "node", "fp")
        .repartition("combo", "tile")
        .sortWithinPartitions("combo", "tile")
    )
    return spread.mapInArrow(lean(_tile_links(combos, max_bits, batch_rows)), "left_id long, right_id long")


def components(prints: DataFrame, max_bits: int = 4, **options) -> DataFrame:
    """``(id, fp)`` of all rows -> ``(fp, component_id)``, one row per distinct fingerprint."""
    nodes = materialize(prints.groupBy("fp").agg(F.min("id").alias("node")), "fingerprints")
    # A fingerprint of rows without ids still links its neighbours: it stands in under a negative name that is replaced below.
    named = nodes.select("fp", "node", F.coalesce("node", -1 - F.abs(F.xxhash64("fp").bitwiseAND(F.lit((1 << 62) - 1)))).alias("name"))
    roots = connected_components(materialize(near_links(named.select(F.lit(0).alias("family"), F.col("name").alias("node"), "fp"), max_bits, **options), "links"))
    joined = named.join(materialize(roots, "roots"), named["name"] == F.col("id"), "left")
    grouped = joined.select("fp", "node", F.coalesce("component_id", "name").alias("root"))
    if nodes.filter("node is null or node < 0").limit(1).count() == 0:
        return materialize(grouped.select("fp", F.col("root").alias("component_id")), "components")
    grouped = materialize(grouped, "rooted")
    least = materialize(grouped.groupBy("root").agg(F.min("node").alias("component_id")), "least")
    return materialize(grouped.join(least, "root").select("fp", "component_id"), "components")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 4, max_bits: int = 4, **options) -> DataFrame:
    """Every row's ``(id_col, fingerprint, component_id)``: fingerprint as 16 hex digits, component_id the least id reachable."""
    prints = materialize(with_fingerprints(docs, id_col, text_col, shingle), "simhash")
    groups = components(prints, max_bits, **options)
    return prints.join(groups, "fp").select(
        F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )


# What follows finds near copies by similarity of word shingles: fingerprints and shared shingles propose pairs, an exact check decides.

_MIX = (0xBF58476D1CE4E5B9, 0x94D049BB133111EB, 0xD6E8FEB86659FD93)


def _word_prints(words: set[bytes], families: int) -> list[int]:
    """Fingerprints of a set of words, one for each of ``families`` hash functions derived from XXH64."""
    if not words:
        return [0] * families
    base = np.fromiter((xxhash.xxh64_intdigest(w, 42) for w in words), np.uint64, len(words))
    out = []
    for k in range(families):
        h = base + np.uint64(_MIX[2] * k % (1 << 64))
        for m in _MIX[:2]:
            h = (h ^ (h >> np.uint64(29))) * np.uint64(m)
        bits = np.unpackbits((h ^ (h >> np.uint64(32))).astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
        out.append(int.from_bytes(np.packbits(bits * 2 > len(h)).tobytes(), "big"))
    return out


def _sketches(families: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            digests, prints = [], []
            for text in batch.column(1):
                words = (text.as_py() or b"").lower().split()
                digests.append(xxhash.xxh3_128_digest(b" ".join(words)))
                prints.append(_word_prints(set(words), families))
            fps = pa.array(np.asarray(prints, np.uint64).reshape(-1).view(np.int64))
            ends = pa.array(np.arange(0, families * batch.num_rows + 1, families, dtype=np.int32))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(digests, pa.binary()), pa.ListArray.from_arrays(ends, fps)], ["id", "digest", "fps"])

    return run


def _shingles(text: bytes | None, size: int) -> np.ndarray:
    """Sorted distinct hashes of the runs of ``size`` words; a shorter text is one run."""
    words = (text or b"").lower().split()
    if len(words) <= size:
        return np.array([xxhash.xxh64_intdigest(b" ".join(words))], np.uint64).view(np.int64)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = np.concatenate(([0], ends[:-1]))[: len(words) - size + 1].tolist()
    stops = (ends[size - 1 :] - 1).tolist()
    hash64 = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((hash64(joined[a:b]) for a, b in zip(starts, stops)), np.uint64, len(starts))).view(np.int64)


def _shingle_sets(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [_shingles(text.as_py(), size) for text in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(sets, pa.list_(pa.int64()))], ["component", "id", "shingles"])

    return run


def _least(n: int, at_least: float) -> int:
    """How many of ``n`` shingles a text at least that similar must share."""
    return max(1, math.ceil(at_least * n - 1e-9))


def _prefixes(size: int, at_least: float, common):
    """Of each text the number of shingles, the first ones in one order for all texts (common ones last, else by hash), and parities of their counts in ``PARITIES`` buckets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = common.value
        for batch in batches:
            counts, firsts, bits = [], [], []
            for text in batch.column(1):
                found = _shingles(text.as_py(), size)
                n = len(found)
                bits.append(np.packbits(np.bincount(found & (PARITIES - 1), minlength=PARITIES) & 1).view(np.int64))
                if len(known):
                    at = np.minimum(np.searchsorted(known, found), len(known) - 1)
                    found = found[np.argsort(known[at] == found, kind="stable")]
                counts.append(n)
                firsts.append(found[: n - _least(n, at_least) + 1])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int32()), pa.array(firsts, pa.list_(pa.int64())), pa.array(bits, pa.list_(pa.int64()))], ["id", "n", "prefix", "bits"])

    return run


def _similar(at_least: float):
    """One tile's documents -> links that span those joined by Jaccard similarity of their shingle sets."""

    def run(table: pa.Table) -> pa.Table:
        ids, sets = table["id"].to_numpy(), table["shingles"].combine_chunks()
        sizes = np.diff(sets.offsets.to_numpy()).astype(np.int64)
        owner = np.repeat(np.arange(len(ids)), sizes)
        _, shingle = np.unique(sets.flatten().to_numpy(), return_inverse=True)
        order = np.argsort(shingle, kind="stable")
        first = np.concatenate(([0], np.cumsum(np.bincount(shingle))))
        holders = owner[order]  # documents of each shingle, one shingle after the other
        starts = np.concatenate(([0], np.cumsum(sizes)))
        label = np.arange(len(ids))
        for i in range(len(ids)):
            mine = shingle[starts[i] : starts[i + 1]]
            counts = first[mine + 1] - first[mine]
            shared = np.bincount(holders[np.repeat(first[mine], counts) + _ranges(counts)], minlength=len(ids))
            near = np.flatnonzero(shared >= at_least * (sizes[i] + sizes - shared) - 1e-9)
            label = _merge(label, np.full(len(near), i), near)
        linked = np.flatnonzero(label != np.arange(len(ids)))
        return pa.table({"left_id": ids[linked], "right_id": ids[label[linked]]})

    return run


PARITIES = 2048  # sets differ in at least as many shingles as in parities
SAMPLE, COMMON = 16, 1 << 19  # one document in so many is searched for common shingles; at most so many are sent to the workers


def _common_shingles(narrow: DataFrame, shingle: int) -> np.ndarray:
    """Sorted hashes of shingles that a sample of the documents repeats. They only set an order: any choice gives the same links."""
    sample = narrow.filter(F.pmod(F.xxhash64("id"), F.lit(SAMPLE)) == 0).select(F.lit(0).cast("long").alias("component"), "id", "text")
    each = sample.mapInArrow(lean(_shingle_sets(shingle)), "component long, id long, shingles array<long>").select(F.explode("shingles").alias("s"))
    often = each.groupBy("s").count().filter("count > 1").orderBy(F.desc("count"), "s").limit(COMMON).select("s")
    return np.sort(often.toArrow()["s"].to_numpy())


def _outlines(narrow: DataFrame, shingle: int, at_least: float) -> DataFrame:
    """``(id, n, prefix, bits)`` of every document: its number of shingles, those of them that a similar text must share one of, and parities that tell unlike sets apart."""
    common = narrow.sparkSession.sparkContext.broadcast(_common_shingles(narrow, shingle))
    return materialize(narrow.mapInArrow(lean(_prefixes(shingle, at_least, common)), "id long, n int, prefix array<long>, bits array<long>"), "prefixes")


def _verified(pairs: DataFrame, narrow: DataFrame, outlines: DataFrame, shingle: int, at_least: float, label: str) -> DataFrame:
    """Those of the pairs ``(left_id, right_id)`` whose shingle sets have Jaccard similarity ``at_least``. Parities refuse most of the others before texts are read."""
    marks = [outlines.select(F.col("id").alias(f"{side}_id"), F.col("n").alias(f"{side}_n"), F.col("bits").alias(f"{side}_bits")) for side in ("left", "right")]
    differ = F.expr("aggregate(zip_with(left_bits, right_bits, (x, y) -> bit_count(x ^ y)), 0, (s, x) -> s + x)")
    may = differ <= F.lit((1 - at_least) / (1 + at_least)) * (F.col("left_n") + F.col("right_n")) + F.lit(1e-9)
    pairs = pairs.distinct().join(marks[0], "left_id").join(marks[1], "right_id").filter(may).select("left_id", "right_id")
    pairs = materialize(pairs.distinct(), label)
    ends = pairs.select(F.explode(F.array("left_id", "right_id")).alias("id")).distinct()
    text = narrow.join(ends, "id", "left_semi").select(F.lit(0).cast("long").alias("component"), "id", "text").dropDuplicates(["id"])
    sets = materialize(text.mapInArrow(lean(_shingle_sets(shingle)), "component long, id long, shingles array<long>").select("id", "shingles"), f"{label}-sets")
    both = pairs.join(sets.select(F.col("id").alias("left_id"), F.col("shingles").alias("x")), "left_id").join(sets.select(F.col("id").alias("right_id"), F.col("shingles").alias("y")), "right_id")
    both = both.withColumn("both", F.size(F.array_intersect("x", "y")))
    near = F.col("both") >= F.lit(at_least) * (F.size("x") + F.size("y") - F.col("both")) - F.lit(1e-9)
    return materialize(both.filter(near).select("left_id", "right_id"), f"{label}-similar")


def _prefix_links(narrow: DataFrame, nodes: DataFrame, known: DataFrame, outlines: DataFrame, shingle: int, at_least: float) -> DataFrame:
    """Links among ``nodes`` that, with the ``known`` ones, span every group of Jaccard similarity ``at_least``.

    Two sets that similar share a shingle among the first n - ceil(at_least n) + 1
    of each, in any order common to all; at the first one they share, what
    follows it must still hold all they have in common. Documents that are
    linked already need no further link: each shared shingle first links its
    documents to one of them, and only those of groups still apart are paired.
    """
    own = outlines.join(nodes, outlines["id"] == nodes["node"], "left_semi").select("id", "n", F.posexplode("prefix").alias("at", "s"))
    own = own.select("s", "id", "n", (F.col("n") - F.col("at")).alias("rest"))
    shared = own.groupBy("s").agg(F.min("id").alias("a"), F.max("id").alias("b")).filter("a <> b").select("s")
    postings = materialize(own.join(materialize(shared, "shared-shingles"), "s"), "postings")

    def apart(links):
        """Postings with their group so far, of shingles whose documents are in several groups."""
        groups = materialize(connected_components(links).withColumnRenamed("id", "member"), "groups-so-far")
        placed = postings.join(groups, postings["id"] == groups["member"], "left").select("s", "id", "n", "rest", F.coalesce("component_id", "id").alias("g"))
        placed = materialize(placed, "placed")
        heads = placed.groupBy("s").agg(F.min("g").alias("low"), F.max("g").alias("high"), F.min(F.struct("g", "id", "n", "rest")).alias("head")).filter("low <> high")
        return placed, materialize(heads.select("s", F.col("head.g").alias("hg"), F.col("head.id").alias("hid"), F.col("head.n").alias("hn"), F.col("head.rest").alias("hrest")), "heads-apart")

    def fits(n, m, rest, other):
        need = F.ceil(F.lit(at_least / (1 + at_least)) * (F.col(n) + F.col(m)) - F.lit(1e-9))
        return F.least(rest, other) >= need

    placed, heads = apart(known)
    to_head = placed.join(heads, "s").filter(F.col("g") != F.col("hg")).filter(fits("n", "hn", "rest", "hrest")).select(F.col("hid").alias("left_id"), F.col("id").alias("right_id"))
    found = _verified(to_head, narrow, outlines, shingle, at_least, "to-head")
    placed, heads = apart(known.unionByName(found))
    open_ = materialize(placed.join(heads.select("s"), "s"), "open-postings")
    other = open_.select("s", *(F.col(c).alias(f"o{c}") for c in ("id", "n", "rest", "g")))
    pairs = open_.join(other, "s").filter("id < oid and g <> og").filter(fits("n", "on", "rest", "orest")).select(F.col("id").alias("left_id"), F.col("oid").alias("right_id"))
    return found.unionByName(_verified(pairs, narrow, outlines, shingle, at_least, "pairs-apart"))


def similar_groups(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, at_least: float = 0.8, families: int = 6, max_bits: int = 4, chunk: int = 256,
) -> DataFrame:
    """``(id, group)`` of the documents that have a near copy; group is the least id.

    Copies word for word are one class. Class representatives whose word-set
    fingerprints lie within ``max_bits`` in any of ``families`` hash families
    form candidate groups; a group of at most ``chunk`` documents is checked as
    a whole, of a larger one the proposed links are: two documents are linked if
    the Jaccard similarity of their word shingles is ``at_least`` that. Pairs
    that nothing proposed are found by shared shingles of their prefixes, so no
    group is missed. Rows without an id take no part; an empty table gives no rows.
    """
    narrow = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("binary").alias("text")).filter("id is not null")
    sketches = materialize(narrow.mapInArrow(lean(_sketches(families)), "id long, digest binary, fps array<long>"), "sketches")
    classes = materialize(sketches.groupBy("digest").agg(F.min("id").alias("node"), F.first("fps").alias("fps"), F.count("*").alias("n")), "classes")
    each = classes.select("node", F.posexplode("fps").alias("family", "fp"))
    heads = materialize(each.groupBy("family", "fp").agg(F.min("node").alias("node"), F.count("*").alias("n")), "heads")
    equal = each.join(heads.filter("n > 1").select("family", "fp", F.col("node").alias("head")), ["family", "fp"]).filter("node <> head")
    links = near_links(heads.select("family", "node", "fp"), max_bits).unionByName(equal.select(F.col("node").alias("left_id"), F.col("head").alias("right_id")))
    links = materialize(links.distinct(), "links")
    found = materialize(connected_components(links).withColumnRenamed("id", "member"), "candidates")

    large = materialize(found.groupBy("component_id").count().filter(F.col("count") > chunk).select("component_id"), "large-candidates")
    small = found.join(large, "component_id", "left_anti")
    text = narrow.join(small, narrow["id"] == small["member"]).select(F.col("component_id").alias("component"), "id", "text")
    sets = text.dropDuplicates(["id"]).mapInArrow(lean(_shingle_sets(shingle)), "component long, id long, shingles array<long>")
    checked = materialize(sets.groupBy("component").applyInArrow(_similar(at_least), "left_id long, right_id long"), "similar")
    outlines = _outlines(narrow, shingle, at_least)
    if not large.isEmpty():
        wide = found.join(large, "component_id", "left_semi").select(F.col("member").alias("left_id"))
        checked = checked.unionByName(_verified(links.join(wide, "left_id", "left_semi"), narrow, outlines, shingle, at_least, "proposed"))
    links = checked.unionByName(_prefix_links(narrow, classes.select("node").distinct(), checked, outlines, shingle, at_least))
    groups = connected_components(materialize(links, "all-similar"))
    copies = sketches.join(classes.filter("n > 1").select("digest", "node"), "digest").select("id", "node")
    own = materialize(copies.unionByName(groups.select("id", F.col("component_id").alias("node"))).distinct(), "grouped")
    return connected_components(own, "id", "node").withColumnRenamed("component_id", "group")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """``docs`` with one document of each group of near copies, the one with the least id; rows without an id, and those sharing one, stay together."""
    groups = similar_groups(docs, id_col, text_col, **options)
    name = fresh(docs, "_gone")
    gone = materialize(groups.filter(F.col("id") != F.col("group")).select(F.col("id").alias(name)), "near-copies")
    return docs.join(gone, docs[id_col].cast("long") == gone[name], "left_anti")
