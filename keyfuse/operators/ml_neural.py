"""The neural matchers over the words of two titles (B-10..B-13), learned end to end in NumPy.

A word's vector is the mean of learned vectors of its hashed character n-grams,
so every word has one. Four ways to compare the two word sequences:

- ``rnn``: gated recurrence over each title in both directions; end states are compared.
- ``attention``: each word is aligned softly with the other title's words and compared with its counterpart; the comparisons are averaged.
- ``hybrid``: alignment and comparison of the recurrence's states, and its end states.
- ``sif``: frequency-weighted means of fixed word vectors, without the direction that titles have in common; only the comparison is learned.

The comparison feeds a two-layer classifier. All of it is trained together with
Adam, in one task, on a bounded sample of the labels that keeps their share of
matches; weights are broadcast and scoring runs in Arrow batches, which encode
each distinct title once. Titles count whole, or in their first ``n`` words;
null ones have no words.
"""

from __future__ import annotations

import pickle
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyfuse.operators.autodiff import Adam, Tensor, cross_entropy, joined, stacked

KINDS = ("rnn", "attention", "hybrid", "sif")
BUCKETS, WIDTH, STATE, HIDDEN = 4096, 32, 32, 48


def grams(word: str) -> list[int]:
    """Buckets of a word's character n-grams; the word itself counts thrice."""
    shown = f"<{word}>"
    parts = [shown[i : i + k] for k in (2, 3, 4) for i in range(max(1, len(shown) - k + 1))] + [shown] * 3
    return [zlib.crc32(p.encode()) % BUCKETS for p in parts]


class Network:
    """The parameters of one kind, and what it computes from titles."""

    def __init__(self, kind: str, n: int | None, frequencies: dict[str, float] | None = None, seed: int = 3):
        self.kind, self.n, self.frequencies, self.common = kind, n, frequencies or {}, np.zeros(WIDTH)
        rng = np.random.default_rng(seed)
        weight = lambda a, b, by=1.0: Tensor(by * rng.standard_normal((a, b)) / np.sqrt(a))
        width = 2 * STATE if kind == "hybrid" else WIDTH
        self.params = {"grams": Tensor(rng.standard_normal((BUCKETS, WIDTH)) / 2)}
        if kind in ("rnn", "hybrid"):
            for way in ("there", "back"):
                self.params |= {f"{way}_in": weight(WIDTH, 3 * STATE), f"{way}_gates": weight(STATE, 2 * STATE), f"{way}_new": weight(STATE, STATE), f"{way}_bias": Tensor(np.zeros(3 * STATE))}
        if kind in ("attention", "hybrid"):
            self.params |= {"align": weight(width, STATE), "compare": weight(3 * width, HIDDEN), "compare_bias": Tensor(np.zeros(HIDDEN))}
        size = {"rnn": 4 * STATE, "attention": 2 * HIDDEN, "hybrid": 2 * HIDDEN + 4 * STATE, "sif": 2 * WIDTH}[kind]
        self.params |= {"first": weight(size, HIDDEN), "first_bias": Tensor(np.zeros(HIDDEN)), "last": weight(HIDDEN, 1), "last_bias": Tensor(np.zeros(1))}

    @property
    def learned(self) -> list[Tensor]:
        return [p for k, p in self.params.items() if not (self.kind == "sif" and k == "grams")]

    def words(self, title: str | None) -> list[str]:
        return (title or "").lower().split()[: self.n]

    def _read(self, titles: list[list[str]]) -> tuple[Tensor, np.ndarray]:
        """Word vectors (title, place, width) and the mask of places that have a word."""
        known = {w: k for k, w in enumerate(dict.fromkeys(w for t in titles for w in t), 1)}
        at = [[0], *map(grams, known)]  # place 0 stands for no word and is masked
        starts = np.cumsum([0, *map(len, at[:-1])])
        vectors = self.params["grams"].means(np.concatenate(at), starts)
        places = np.zeros((len(titles), max(1, max(map(len, titles), default=1))), int)
        for k, t in enumerate(titles):
            places[k, : len(t)] = [known[w] for w in t]
        mask = (places > 0).astype(float)
        return vectors.rows(places) * mask[:, :, None], mask

    def _run(self, x: Tensor, mask: np.ndarray, way: str) -> tuple[list[Tensor], Tensor]:
        """The recurrence's state after each place, and at the end; places without a word leave it as it is."""
        p, (rows, steps) = self.params, mask.shape
        fed, h, states = x @ p[f"{way}_in"] + p[f"{way}_bias"], Tensor(np.zeros((rows, STATE))), [None] * steps
        for t in range(steps) if way == "there" else reversed(range(steps)):
            now = fed[:, t]
            gates = (now[:, : 2 * STATE] + h @ p[f"{way}_gates"]).sigmoid()
            keep, reset = gates[:, :STATE], gates[:, STATE:]
            new = (now[:, 2 * STATE :] + (reset * h) @ p[f"{way}_new"]).tanh()
            here = mask[:, t : t + 1]
            h = h + (new - h) * (Tensor(np.ones((1, 1))) - keep) * here
            states[t] = h
        return states, h

    def encode(self, titles: list[list[str]]) -> tuple[Tensor | None, Tensor | None, np.ndarray]:
        """Of each title its word states, its end state (one of both may be none) and the mask."""
        x, mask = self._read(titles)
        if self.kind == "attention":
            return x, None, mask
        if self.kind == "sif":
            weight = np.array([[1e-3 / (1e-3 + self.frequencies.get(w, 0.0)) for w in t] + [0.0] * (mask.shape[1] - len(t)) for t in titles]) / np.maximum(mask.sum(axis=1, keepdims=True), 1)
            mean = (x * weight[:, :, None]).sum(1)
            return None, mean - Tensor((mean.value @ self.common)[:, None] * self.common), mask
        (a, end_a), (b, end_b) = (self._run(x, mask, way) for way in ("there", "back"))
        return (joined([stacked(a), stacked(b)]) if self.kind == "hybrid" else None), joined([end_a, end_b]), mask

    def logits(self, left: list[list[str]], right: list[list[str]]) -> Tensor:
        """Scores of pairs of titles, given in words; each distinct title is encoded once."""
        place: dict[tuple, int] = {}
        at = [np.array([place.setdefault(tuple(t), len(place)) for t in side], int) for side in (left, right)]
        return self.compare(self.encode([list(t) for t in place]), at)

    def compare(self, encoded: tuple[Tensor | None, Tensor | None, np.ndarray], at: list[np.ndarray]) -> Tensor:
        """Scores of pairs of encoded titles: ``at`` has the places of the left and the right ones."""
        (states, ends, mask), p, parts = encoded, self.params, []
        if ends is not None:
            a, b = (ends.rows(k) for k in at)
            parts += [(a - b).abs(), a * b]
        if states is not None:
            (a, b), (ma, mb) = (states.rows(k) for k in at), (mask[k] for k in at)
            scores = (a @ p["align"]) @ (b @ p["align"]).turned()
            for x, y, e, mx, my in ((a, b, scores, ma, mb), (b, a, scores.turned(), mb, ma)):
                other = e.softmax(np.broadcast_to(my[:, None, :], e.value.shape)) @ y
                seen = (joined([x, other, (x - other).abs()]) @ p["compare"] + p["compare_bias"]).relu()
                parts.append((seen * (mx / np.maximum(mx.sum(axis=1, keepdims=True), 1))[:, :, None]).sum(1))
        hidden = (joined(parts) @ p["first"] + p["first_bias"]).relu()
        return (hidden @ p["last"] + p["last_bias"])[:, 0]

    def find_common(self, titles: list[list[str]]) -> None:
        """The first singular direction of the titles' means, which is left out of them from now on."""
        self.common = np.zeros(WIDTH)
        _, means, _ = self.encode(titles)
        self.common = np.linalg.svd(means.value, full_matrices=False)[2][0]


@dataclass
class NeuralMatcher:
    kind: str
    network: Network
    threshold: float = 0.5
    batch: int = 2048

    def scores(self, left, right) -> np.ndarray:
        words = self.network.words
        out = [np.zeros(0)]
        for at in range(0, len(left), self.batch):
            z = self.network.logits([words(t) for t in left[at : at + self.batch]], [words(t) for t in right[at : at + self.batch]]).value
            out.append(1 / (1 + np.exp(-np.clip(z, -60, 60))))
        return np.concatenate(out)

    def judge(self, titles: list[list[str]]):
        """A function of the places of left and right titles: which pairs match. Titles, given in words, are encoded once.

        Where only end states are compared, a pass in single precision decides
        pairs whose score is further from the threshold than its rounding can
        reach; the others, and all pairs of other kinds, take double precision.
        """
        net = self.network
        encoded = net.encode(titles)
        states, ends, _ = encoded

        def exact(i: np.ndarray, j: np.ndarray) -> np.ndarray:
            z = np.concatenate([np.zeros(0), *[net.compare(encoded, [i[k : k + self.batch], j[k : k + self.batch]]).value for k in range(0, len(i), self.batch)]])
            return 1 / (1 + np.exp(-np.clip(z, -60, 60))) >= self.threshold

        if states is not None or not 1e-20 < self.threshold < 1 - 1e-12:
            return exact
        e, first, last = ends.value.astype(np.float32), net.params["first"].value, net.params["last"].value[:, 0]
        bias, end, level = net.params["first_bias"].value, float(net.params["last_bias"].value[0]), float(np.log(self.threshold / (1 - self.threshold)))
        width, most = e.shape[1], float(np.abs(ends.value).max(initial=0.0))
        reach = 2 * most * np.abs(first[:width]).sum(axis=0) + most * most * np.abs(first[width:]).sum(axis=0) + np.abs(bias)  # of a hidden unit
        unsure = 2.0**-23 * (2 * width + len(last) + 24) * (float(np.abs(last) @ reach) + abs(end) + abs(level)) + 1e-6
        first, bias, last = (x.astype(np.float32) for x in (first, bias, last))

        def screened(i: np.ndarray, j: np.ndarray) -> np.ndarray:
            step = 1024  # what it takes stays in the cache
            z, seen = np.empty(len(i), np.float32), np.empty((step, 2 * width), np.float32)
            for k in range(0, len(i), step):
                a, b = e[i[k : k + step]], e[j[k : k + step]]
                part = seen[: len(a)]
                np.multiply(a, b, out=part[:, width:])
                np.subtract(a, b, out=a)
                np.abs(a, out=part[:, :width])
                hidden = part @ first
                hidden += bias
                np.maximum(hidden, 0, out=hidden)
                z[k : k + step] = hidden @ last
            away = z.astype(float) + end - level
            yes, near = away > 0, np.flatnonzero(np.abs(away) <= unsure)
            yes[near] = exact(i[near], j[near])
            return yes

        return screened

    def predict(self, pairs: DataFrame) -> DataFrame:
        held = pairs.sparkSession.sparkContext.broadcast(self)

        @F.pandas_udf("double")
        def score(batches: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
            for left, right in batches:
                yield pd.Series(held.value.scores(left.tolist(), right.tolist()), dtype="float64")

        out = pairs.withColumn("score", score("left_title", "right_title"))
        return out.withColumn("prediction", (F.col("score") >= self.threshold).cast("int"))


def sample(train: DataFrame, most: int) -> DataFrame:
    """About ``most`` of the pairs, chosen by a hash of both ids: matches and others keep their shares. All, if there are no more."""
    total = train.count()
    if total <= most:
        return train
    return train.filter(F.pmod(F.xxhash64("left_id", "right_id"), F.lit(1 << 20)) < int((1 << 20) * most / total))


def trained(kind: str, rows: pd.DataFrame, n: int | None, epochs: int = 8, seed: int = 1, match_weight: float = 2.0) -> Network:
    """The network of one kind after ``epochs`` over ``rows``; a match weighs ``match_weight`` others."""
    rows = rows.sort_values(["left_id", "right_id"])
    net, rng = Network(kind, n), np.random.default_rng(seed)
    left, right = ([net.words(t) for t in rows[c]] for c in ("left_title", "right_title"))
    y, titles = rows["label"].to_numpy(float), [list(t) for t in dict.fromkeys(map(tuple, [*left, *right]))]
    if kind == "sif" and titles:
        net.frequencies = pd.Series([w for t in titles for w in t], dtype=object).value_counts(normalize=True).to_dict()
        net.find_common(titles)
    adam, weights = Adam(net.learned), np.where(y > 0, match_weight, 1.0)
    for _ in range(epochs):
        order = rng.permutation(len(y))
        for at in range(0, len(order), 256):
            part = order[at : at + 256]
            cross_entropy(net.logits([left[k] for k in part], [right[k] for k in part]), y[part], weights[part]).backward()
            adam.step()
    for p in net.params.values():
        p.grad = None
    return net


def fit(kind: str, train: DataFrame, n: int | None = 4, max_train: int = 20_000, **options) -> NeuralMatcher:
    """``train``: pairs with both titles and ``label``. About ``max_train`` of them are used, with the share of matches that all have."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        yield pd.DataFrame({"network": [pickle.dumps(trained(kind, pd.concat(list(frames)), n, **options))]})

    rows = sample(train.select("left_id", "right_id", "left_title", "right_title", "label"), max_train)
    made = rows.repartition(1).mapInPandas(run, "network binary").first()
    return NeuralMatcher(kind, pickle.loads(made["network"]) if made else Network(kind, n))
