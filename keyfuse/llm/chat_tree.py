"""Chat formatting as a prefix tree: turns that conversations share are emitted once.

A conversation is a path of turns; a tree node is a turn together with all
turns before it, named by a chained digest. Distinct paths are sorted by their
node names, which is depth-first order: a path's new nodes are the suffix that
no earlier path has. So a node's place follows from (first path through it,
depth), and offsets are running sums over range-sorted paths; no tree is ever
gathered in one task, however many conversations begin alike. What a node may
attend to are the emitted stretches of its ancestors: one interval for each
earlier path that its own path branched from, and the part of its own stretch
before it. Position ids count along the path, not along the emission.

A turn is ``<|turn|>role\\n`` + text + ``\\n<|end|>\\n``. Control strings inside
roles and texts get a backslash before them (before the backslashes that may
already stand there), so an unescaped control string is always the template's,
and :func:`parse` gives back every role and text exactly.

Defined results: a null text or role is an empty one. Rows of a conversation
are ordered by turn (null first), then role, then text; repeated rows are
repeated turns. Rows without a conversation id form one conversation. An empty
table gives no rows. Only the four columns that are named are read; others may
have any name. A conversation's list of turn digests must fit in a task; its
texts need not be gathered to format it, only to digest what is read back
(:func:`digests`). Texts meet the tokenizer in slices of ``SLICE`` characters,
so memory does not grow with the rows of a batch; one text is never split.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keyfuse.plans.workspace import materialize

TURN, END = "<|turn|>", "<|end|>"
#: Strings that a model or another template may take for control. Fixed values.
CONTROL = (
    TURN, END, "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|im_start|>", "<|im_end|>", "<|endoftext|>", "<|startoftext|>",
    "<|system|>", "<|user|>", "<|assistant|>", "<|eot_id|>", "<|start_header_id|>", "<|end_header_id|>", "<|begin_of_text|>", "<|end_of_text|>",
)
_ANY = "|".join(re.escape(c) for c in CONTROL)
_PLAIN, _ESCAPED = re.compile(rf"\\*(?:{_ANY})"), re.compile(rf"\\(\\*(?:{_ANY}))")
_SHAPE = re.compile(rf"(?<!\\){re.escape(TURN)}(.*?)\n(.*)\n(?<!\\){re.escape(END)}\n\Z", re.S)


def escape(text: str) -> str:
    return _PLAIN.sub(lambda m: "\\" + m.group(), text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1", text)


def segments(role: str, text: str) -> tuple[str, str, str]:
    """Head, text and tail of a formatted turn. A line break in a role becomes a vertical tab pair, kept apart by doubling."""
    shown = escape(role.replace("\x0b", "\x0b\x0b").replace("\n", "\x0b "))
    return f"{TURN}{shown}\n", escape(text), f"\n{END}\n"


def parse(formatted: str) -> tuple[str, str]:
    """Role and text of one formatted turn."""
    role, text = _SHAPE.match(formatted).groups()
    role = re.sub("\x0b([\x0b ])", lambda m: "\n" if m.group(1) == " " else "\x0b", unescape(role))
    return role, unescape(text)


SLICE = 1 << 18  # characters encoded, or decoded, at a time
_tokenizers: dict = {}


def _tokenizer(path: str):
    if path not in _tokenizers:
        from tokenizers import Tokenizer

        _tokenizers[path] = Tokenizer.from_file(path)
        _tokenizers[path].encode_special_tokens = True
    return _tokenizers[path]


@dataclass
class Formatted:
    """``nodes``: what is emitted, one row per tree node. ``paths``: (path, depth, key) of each distinct conversation.
    ``conversations``: (conv_id, path)."""

    nodes: DataFrame
    paths: DataFrame
    conversations: DataFrame


def _slices(sizes: list[int], most: int = SLICE) -> Iterator[slice]:
    """Consecutive slices that hold ``most`` in all, or one item that is larger."""
    start, held = 0, 0
    for at, size in enumerate(sizes):
        if at > start and held + size > most:
            yield slice(start, at)
            start, held = at, 0
        held += size
    if start < len(sizes):
        yield slice(start, len(sizes))


def _chain(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        keys = []
        for turns in batch.column(1).to_pylist():
            at, path = b"", []
            for turn in turns:
                at = hashlib.blake2b(at + turn, digest_size=32).digest()
                path.append(at)
            keys.append(path)
        kinds = pa.list_(pa.binary())
        cols = [batch.column(0), pa.array([k[-1] for k in keys], pa.binary()), pa.array(keys, kinds), batch.column(1).cast(kinds)]
        yield pa.RecordBatch.from_arrays(cols, ["conv_id", "leaf", "keys", "turns"])


def _encode(tokenizer: str, learn_from: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = _tokenizer(tokenizer)

        def encode(texts: list[str]) -> list[np.ndarray]:
            """Ids alone: what else an encoding holds goes with the slice."""
            return [np.asarray(e.ids, "<u4") for e in tool.encode_batch_fast(texts, add_special_tokens=False)]

        (tail,) = encode([segments("", "")[2]])
        for batch in batches:
            known = batch.column(1).unique().to_pylist()
            heads = dict(zip(known, encode([segments(r, "")[0] for r in known])))
            for part in _slices(pc.utf8_length(batch.column(2)).to_pylist()):
                rows = batch.slice(part.start, part.stop - part.start)
                ids, n, start, stop = [], [], [], []
                roles = rows.column(1).to_pylist()
                for role, text in zip(roles, encode([escape(t) for t in rows.column(2).to_pylist()])):
                    whole, taught = np.concatenate((heads[role], text, tail)), role == learn_from
                    ids.append(whole.tobytes())
                    n.append(len(whole))
                    start.append(len(heads[role]) if taught else 0)
                    stop.append(len(heads[role]) + len(text) if taught else 0)
                cols = [rows.column(0), rows.column(1), *[pa.array(x, pa.int32()) for x in (n, start, stop)], pa.array(ids, pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, ["turn_hash", "role", "n_tokens", "loss_start", "loss_stop", "ids"])

    return run


def format_conversations(rows: DataFrame, tokenizer: str, learn_from: str = "assistant", turn_col: str = "turn", conv_col: str = "conv_id") -> Formatted:
    """Rows ``(conv_col, turn_col, role, text)`` -> the emitted tree.

    Node columns: key, parent (null at a root), depth (from 1), role, start (token
    offset in the emission), n_tokens, position (id of its first token; they
    ascend by one), loss_start and loss_stop (tokens inside the node that are
    learnt), ids (little-endian 32-bit), attends (intervals of the emission that
    its tokens see, besides earlier tokens of the node itself), path.
    """
    role, text = F.coalesce("role", F.lit("")), F.coalesce("text", F.lit(""))
    digest = F.unhex(F.sha2(F.concat(F.length(role).cast("string"), F.lit(":"), role, text).cast("binary"), 256))
    turns = materialize(rows.select(F.col(conv_col).alias("conv_id"), F.col(turn_col).alias("turn"), role.alias("role"), text.alias("text"), digest.alias("h")), "turns")

    placed = turns.select("conv_id", F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "role", "text")).alias("at"), "h")
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("at", "h"))), lambda t: t["h"])
    listed = placed.groupBy("conv_id").agg(ordered.alias("turns"))
    kind = turns.schema["conv_id"].dataType.simpleString()
    chained = materialize(listed.mapInArrow(_chain, f"conv_id {kind}, leaf binary, keys array<binary>, turns array<binary>"), "chains")
    distinct = chained.groupBy("leaf").agg(F.first("keys").alias("keys"), F.first("turns").alias("turns"))
    paths = materialize(distinct.orderBy("keys").withColumn("path", F.monotonically_increasing_id()), "paths")

    contents = turns.groupBy("h").agg(F.first("role").alias("role"), F.first("text").alias("text"))
    encoded = materialize(
        contents.mapInArrow(_encode(tokenizer, learn_from), "turn_hash binary, role string, n_tokens int, loss_start int, loss_stop int, ids binary"), "contents"
    )
    steps = paths.select("path", F.posexplode(F.arrays_zip("keys", "turns")).alias("depth", "step"))
    steps = steps.select("path", (F.col("depth") + 1).alias("depth"), F.col("step.keys").alias("key"), F.col("step.turns").alias("turn_hash"))
    along = Window.partitionBy("path").orderBy("depth")
    before = along.rowsBetween(Window.unboundedPreceding, -1)
    sized = steps.join(encoded.select("turn_hash", "n_tokens"), "turn_hash")
    sized = materialize(
        sized.withColumn("position", F.coalesce(F.sum("n_tokens").over(before), F.lit(0))).withColumn("parent", F.lag("key").over(along)), "steps"
    )
    owner = materialize(sized.groupBy("key").agg(F.min("path").alias("owner")), "owners")
    owned = materialize(sized.join(owner, "key"), "owned")

    new = owned.filter("path = owner")
    lengths = new.groupBy("path").agg(F.sum("n_tokens").alias("length")).withColumn("bucket", F.shiftright("path", 33))
    buckets = lengths.groupBy("bucket").agg(F.sum("length").alias("length"))
    ahead = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)  # one row per sorted partition
    buckets = buckets.select("bucket", F.coalesce(F.sum("length").over(ahead), F.lit(0)).alias("base"))
    inside = Window.partitionBy("bucket").orderBy("path").rowsBetween(Window.unboundedPreceding, -1)
    offsets = lengths.withColumn("within", F.coalesce(F.sum("length").over(inside), F.lit(0))).join(F.broadcast(buckets), "bucket")
    offsets = materialize(offsets.select("path", (F.col("base") + F.col("within")).alias("offset")), "offsets")
    placed = new.join(offsets, "path").withColumn("start", F.col("offset") + F.coalesce(F.sum("n_tokens").over(before), F.lit(0)))
    placed = materialize(placed.select("key", "parent", "path", "depth", "turn_hash", "n_tokens", "position", "offset", "start"), "placed")

    borrowed = owned.filter("path <> owner").select("path", "key", "owner", "n_tokens").join(placed.select("key", "start"), "key")
    stretches = borrowed.groupBy("path", "owner").agg(F.min("start").alias("start"), F.max(F.col("start") + F.col("n_tokens")).alias("stop"))
    context = materialize(stretches.groupBy("path").agg(F.array_sort(F.collect_list(F.struct("start", "stop"))).alias("context")), "contexts")
    own = F.when(F.col("start") > F.col("offset"), F.array(F.struct(F.col("offset").alias("start"), F.col("start").alias("stop")))).otherwise(
        F.array().cast("array<struct<start:bigint,stop:bigint>>")
    )
    empty = F.array().cast("array<struct<start:bigint,stop:bigint>>")
    nodes = placed.join(context, "path", "left").withColumn("attends", F.concat(F.coalesce("context", empty), own)).drop("context", "offset")
    nodes = materialize(nodes.join(encoded.drop("n_tokens"), "turn_hash").drop("turn_hash"), "nodes")
    known = chained.select("conv_id", "leaf").join(paths.select("leaf", "path"), "leaf").select("conv_id", "path")
    return Formatted(nodes, sized.select("path", "depth", "key"), known)


def read_back(nodes: DataFrame, tokenizer: str) -> DataFrame:
    """Emitted nodes -> ``key, role, text, learnt, formatted_chars``: decoded from ids, parsed and unescaped; learnt is the text under the loss mask."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decode = _tokenizer(tokenizer).decode_batch
        for batch in batches:
            for part in _slices([n // 4 for n in pc.binary_length(batch.column(1)).to_pylist()], SLICE // 4):
                rows = batch.slice(part.start, part.stop - part.start)
                ids = [np.frombuffer(x, "<u4") for x in rows.column(1).to_pylist()]
                whole = decode([x.tolist() for x in ids], skip_special_tokens=False)
                spans = zip(ids, rows.column(2).to_pylist(), rows.column(3).to_pylist())
                masked = decode([x[a:b].tolist() for x, a, b in spans], skip_special_tokens=False)
                roles, texts = zip(*map(parse, whole))
                cols = [rows.column(0), *[pa.array(x, pa.string()) for x in (roles, texts, [unescape(m) for m in masked])], pa.array([len(w) for w in whole], pa.int64())]
                yield pa.RecordBatch.from_arrays(cols, ["key", "role", "text", "learnt", "formatted_chars"])

    return nodes.select("key", "ids", "loss_start", "loss_stop").mapInArrow(run, "key binary, role string, text string, learnt string, formatted_chars long")


def digests(made: Formatted, tokenizer: str) -> DataFrame:
    """Per conversation what its path through the emitted tree says, as counts and digests."""
    read = materialize(read_back(made.nodes, tokenizer), "read-back")
    turns = made.paths.join(read, "key").groupBy("path").agg(
        F.array_sort(F.collect_list(F.struct("depth", "role", "text", "learnt"))).alias("t"), F.sum("formatted_chars").alias("formatted_chars")
    )
    said = F.array_join(F.transform("t", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    learnt = F.array_join(F.transform("t", lambda t: t["learnt"]), "")
    summed = materialize(
        turns.select(
            "path", F.size("t").cast("long").alias("n_turns"), F.sha2(said.cast("binary"), 256).alias("turns_sha256"),
            F.length(learnt).cast("long").alias("loss_chars"), F.sha2(learnt.cast("binary"), 256).alias("loss_sha256"), "formatted_chars",
        ), "digests",
    )
    return made.conversations.join(summed, "path").drop("path")
