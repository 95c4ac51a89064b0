"""Operator 10: document quality from a linear-chain conditional random field over lines.

Each line is good or bad. A line's features are shares and shapes of its own
(symbols, capitals, exclamation marks, bars, repeated words, lengths, digits),
whether the document has the line before, and the main ones of the lines next
to it. Forward and backward sums give each line's chance to be good; a
document's chance is the mean over its lines, weighted by their lengths, and a
logistic curve fitted on the same labels turns it into the score.

Labels are of documents, so those of lines are hidden: training raises the
likelihood of the documents' labels given the length-weighted chances, and a
bad document may well have good lines. The gradient of a chance with respect to
a weight is a covariance under the chain, and comes from a second pass with
slightly shifted scores. Training reads at most about TRAIN_DOCS labelled
documents, taken by a hash of the identifier, as far as they have TRAIN_LINES
lines together, and every line of each; RUN_LINES adjacent lines make a chain.
Every document is scored on all its lines, as one chain.

Inputs: a null or empty text is one empty line. Without labels of both kinds
the score is the share of good labels (0.5 if there are none).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

#: Bounds of the sample of labelled documents: their number, and that of all their lines.
TRAIN_DOCS, TRAIN_LINES = 6000, 400_000
RUN_LINES = 64
STEPS = 120
#: Penalties of weights and of moves: a chain that may not switch labels would label documents, not lines.
WEIGHT_PENALTY, MOVE_PENALTY = 1e-3, 3e-2
#: How steeply a document's label follows its chance in training.
STEEPNESS = 8.0
GOOD_FROM = 0.7

_SYMBOLS, _UPPER, _DIGITS = b"#$%&*@^~<>{}[]\\=_", bytes(range(65, 91)), b"0123456789"
_EDGES = {
    "symbols": (0.002, 0.02, 0.05, 0.1, 0.2),
    "upper": (0.05, 0.15, 0.4, 0.7),
    "shouts": (0.01, 0.1, 0.5),
    "bars": (0.01, 0.1, 0.4),
    "fresh": (0.2, 0.4, 0.6, 0.8, 0.95),
    "digits": (0.01, 0.05, 0.2),
    "word_length": (2, 4, 5.5, 7, 9, 14),
    "words": (1, 2, 4, 8, 16, 40, 120),
}
#: Measures that the neighbouring lines lend.
_LENT = ("symbols", "upper", "shouts", "bars", "fresh")


def measures(line: bytes) -> tuple[float, ...]:
    n = len(line) or 1
    words = line.split()
    w = len(words) or 1
    return (
        (len(line) - len(line.translate(None, _SYMBOLS))) / n,
        (len(line) - len(line.translate(None, _UPPER))) / n,
        line.count(b"!") / w,
        line.count(b"|") / w,
        len(set(words)) / w,
        (len(line) - len(line.translate(None, _DIGITS))) / n,
        (n - w + 1) / w,
        len(words),
    )


def line_features(texts: list[bytes | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """One row of 0/1 features for each line of all texts, line lengths, and lines per text."""
    rows, lengths, again, counts = [], [], [], []
    for text in texts:
        lines = (text or b"").split(b"\n")
        counts.append(len(lines))
        seen: set[bytes] = set()
        for line in lines:
            rows.append(measures(line))
            lengths.append(len(line) + 1)
            again.append(line in seen and len(line) > 0)
            seen.add(line)
    m = np.array(rows)
    own = {name: np.searchsorted(edges, m[:, i], side="right") for i, (name, edges) in enumerate(_EDGES.items())}
    counts_ = np.array(counts)
    last = np.cumsum(counts_) - 1
    first = last - counts_ + 1
    parts = [np.ones((len(m), 1), dtype=np.float32), np.array(again, dtype=np.float32)[:, None]]
    for name, edges in _EDGES.items():
        parts.append((own[name][:, None] >= np.arange(1, len(edges) + 1)).astype(np.float32))
    for step, edge in ((1, first), (-1, last)):
        at = np.arange(len(m)) - step
        at[edge] = edge  # at the ends, the line itself
        for name in _LENT:
            parts.append((own[name][at][:, None] >= np.arange(1, len(_EDGES[name]) + 1)).astype(np.float32))
    return np.concatenate(parts, axis=1), np.array(lengths, dtype=np.float64), counts_


N_FEATURES = 2 + sum(map(len, _EDGES.values())) + 2 * sum(len(_EDGES[n]) for n in _LENT)


def _padded(emit: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Line scores (lines x 2) as documents x lines x 2, and which cells are lines."""
    width = int(counts.max())
    mask = np.arange(width)[None, :] < counts[:, None]
    out = np.zeros((len(counts), width, 2))
    out[mask] = emit
    return out, mask


def marginals(emit: np.ndarray, counts: np.ndarray, move: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each line its label's chances (lines x 2), the expected moves (2 x 2), and each document's log normaliser."""
    x, mask = _padded(emit, counts)
    d, n, _ = x.shape
    fore, back = np.empty_like(x), np.zeros_like(x)
    fore[:, 0] = x[:, 0]
    for t in range(1, n):
        step = np.logaddexp(fore[:, t - 1, 0, None] + move[0], fore[:, t - 1, 1, None] + move[1]) + x[:, t]
        fore[:, t] = np.where(mask[:, t, None], step, fore[:, t - 1])
    for t in range(n - 2, -1, -1):
        ahead = x[:, t + 1] + back[:, t + 1]
        step = np.logaddexp(move[None, :, 0] + ahead[:, 0, None], move[None, :, 1] + ahead[:, 1, None])
        back[:, t] = np.where(mask[:, t + 1, None], step, 0)
    log_z = np.logaddexp(fore[:, -1, 0], fore[:, -1, 1])
    chance = np.exp(fore + back - log_z[:, None, None])
    moves = np.zeros((2, 2))
    if n > 1:
        pair = fore[:, :-1, :, None] + move + (x + back)[:, 1:, None, :] - log_z[:, None, None, None]
        moves = np.exp(pair[mask[:, 1:]]).sum(axis=0)
    return chance[mask], moves, log_z


class LineField:
    """Weights of features for good over bad, and of moves between labels."""

    def __init__(self) -> None:
        self.weights = np.zeros(N_FEATURES)
        self.move = np.zeros((2, 2))
        self.slope, self.offset, self.constant = 1.0, 0.0, None

    def _emit(self, features: np.ndarray) -> np.ndarray:
        s = features @ self.weights
        return np.stack([np.zeros_like(s), s], axis=1)

    def chances(self, features: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """The chance of each line to be good, in groups of documents of like numbers of lines."""
        emit, out = self._emit(features), np.empty(len(features))
        ends = np.cumsum(counts)
        order = np.argsort(counts, kind="stable")
        for at in range(0, len(order), 64):
            group = order[at : at + 64]
            lines = np.concatenate([np.arange(ends[i] - counts[i], ends[i]) for i in group])
            out[lines] = marginals(emit[lines], counts[group], self.move)[0][:, 1]
        return out

    def raw(self, features: np.ndarray, lengths: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Length-weighted chance of good lines for each document."""
        owner = np.repeat(np.arange(len(counts)), counts)
        return np.bincount(owner, self.chances(features, counts) * lengths) / np.bincount(owner, lengths)

    def lines(self, text: bytes | None) -> np.ndarray:
        """The chance of each line of a text to be good."""
        if self.constant is not None:
            return np.full((text or b"").count(b"\n") + 1, self.constant)
        features, _, counts = line_features([text])
        return self.chances(features, counts)

    def score(self, texts: list[bytes | None]) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(texts), self.constant)
        return self._curve(self.raw(*line_features(texts)))

    def _curve(self, raw: np.ndarray) -> np.ndarray:
        p = np.clip(raw, 1e-6, 1 - 1e-6)
        return 1 / (1 + np.exp(-(self.slope * np.log(p / (1 - p)) + self.offset)))

    def fit(self, features: np.ndarray, lengths: np.ndarray, counts: np.ndarray, labels: np.ndarray, steps: int = STEPS) -> LineField:
        if not len(labels) or labels.min() == labels.max():
            self.constant = float(labels.mean()) if len(labels) else 0.5
            return self
        owner = np.repeat(np.arange(len(counts)), counts)
        weight = lengths / np.bincount(owner, lengths)[owner]
        runs = np.concatenate([np.minimum(RUN_LINES, n - np.arange(0, n, RUN_LINES)) for n in counts.tolist()])
        order = np.argsort(runs, kind="stable")
        ends = np.cumsum(runs)
        groups = [order[at : at + 1024] for at in range(0, len(order), 1024)]
        lines = [np.concatenate([np.arange(ends[i] - runs[i], ends[i]) for i in g]) for g in groups]
        held = np.zeros(N_FEATURES + 4)
        penalty = np.concatenate([np.full(N_FEATURES, WEIGHT_PENALTY), np.full(4, MOVE_PENALTY)])
        mean, square = np.zeros_like(held), np.zeros_like(held)
        shift = 1e-4

        def chances(emit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            good, moves = np.empty(len(emit)), np.zeros((2, 2))
            for g, at in zip(groups, lines):
                chance, m, _ = marginals(emit[at], runs[g], self.move)
                good[at] = chance[:, 1]
                moves += m
            return good, moves

        for step in range(1, steps + 1):
            emit = self._emit(features)
            good, moves = chances(emit)
            share = np.bincount(owner, good * weight)
            pull = STEEPNESS * (1 / (1 + np.exp(-STEEPNESS * (share - 0.5))) - labels)
            emit[:, 1] += shift * pull[owner] * weight
            good_there, moves_there = chances(emit)
            slope = np.concatenate([features.T @ (good_there - good), (moves_there - moves).ravel()]) / (shift * len(labels)) + penalty * held
            mean, square = 0.9 * mean + 0.1 * slope, 0.99 * square + 0.01 * slope**2
            held = held - 0.1 * (mean / (1 - 0.9**step)) / (np.sqrt(square / (1 - 0.99**step)) + 1e-8)
            self.weights, self.move = held[:N_FEATURES], held[N_FEATURES:].reshape(2, 2)
        self._fit_curve(self.raw(features, lengths, counts), labels)
        return self

    def _fit_curve(self, raw: np.ndarray, labels: np.ndarray) -> None:
        """Newton steps for a logistic curve over the log odds."""
        p = np.clip(raw, 1e-6, 1 - 1e-6)
        x = np.stack([np.log(p / (1 - p)), np.ones_like(p)], axis=1)
        w = np.array([1.0, 0.0])
        for _ in range(30):
            q = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
            w = w + np.linalg.solve((x * (q * (1 - q))[:, None]).T @ x + 1e-2 * np.eye(2), x.T @ (labels - q) - 1e-2 * w)
        self.slope, self.offset = max(float(w[0]), 1e-3), float(w[1])


def fit(labelled: DataFrame, max_docs: int = TRAIN_DOCS, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> LineField:
    """Fit on about max_docs rows with a label of 0 or 1."""
    rows = labelled.where(F.col(label_col).isin(0, 1)).select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"), F.col(label_col).cast("int").alias("label"))
    total = rows.select("id").count()
    if total > max_docs:
        rows = rows.where(F.pmod(F.xxhash64("id", F.lit(10)), F.lit(1 << 31)) < int(max_docs / total * (1 << 31)))
    # whole documents, in order of a hash, as far as the bound on lines goes; the window is over the sample only
    sizes = rows.select("id", F.xxhash64("id", F.lit(11)).alias("h"), F.coalesce(F.regexp_count("text", F.lit("\n")), F.lit(0)).cast("long").alias("n"))
    taken = sizes.groupBy("id").agg(F.min("h").alias("h"), F.sum(F.col("n") + 1).alias("n")).withColumn("all", F.sum("n").over(Window.orderBy("h", "id").rowsBetween(Window.unboundedPreceding, 0))).where(F.col("all") <= TRAIN_LINES)
    rows = rows.join(F.broadcast(taken.select(F.col("id").alias("_id"))), F.col("id").eqNullSafe(F.col("_id")), "left_semi")
    schema = pa.schema([("id", pa.string()), ("label", pa.int32()), ("lines", pa.int32()), ("features", pa.binary()), ("lengths", pa.binary())])

    def measured(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in bs:
            out = []
            for i, t, y in zip(b.column(0).to_pylist(), common.utf8(b.column(1)), b.column(2).to_pylist()):
                f, n, _ = line_features([t])
                out.append((i, y, len(n), np.packbits(f.astype(bool), axis=1).tobytes(), n.astype("<f8").tobytes()))
            yield common.batch_of(out, schema)

    got = rows.withColumn("id", F.col("id").cast("string")).mapInArrow(measured, "id string, label int, lines int, features binary, lengths binary").orderBy("id", "label", "lengths").collect()
    if not got:
        return LineField().fit(np.zeros((0, N_FEATURES)), np.zeros(0), np.zeros(0, dtype=int), np.zeros(0))
    width = -(-N_FEATURES // 8)
    features = np.concatenate([np.unpackbits(np.frombuffer(r.features, dtype=np.uint8).reshape(-1, width), axis=1)[:, :N_FEATURES] for r in got]).astype(np.float32)
    return LineField().fit(features, np.concatenate([np.frombuffer(r.lengths, dtype="<f8") for r in got]), np.array([r.lines for r in got]), np.array([r.label for r in got], dtype=float))


def label_lines(docs: DataFrame, field: LineField, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, line (from 0), chance (of being good) and good (at 0.5 or more) of every line."""
    common.prepare(docs.sparkSession)
    shared = common.broadcast(docs.sparkSession, field)

    @F.arrow_udf("array<double>")
    def of(texts: pa.Array) -> pa.Array:
        common.entering()
        return pa.array([shared.value.lines(t).tolist() for t in common.utf8(texts)], type=pa.list_(pa.float64()))

    held = docs.select(F.col(id_col).alias("doc_id"), of(F.col(text_col).cast("string")).alias("chances"))
    return held.select("doc_id", F.posexplode("chances").alias("line", "chance")).withColumn("good", F.col("chance") >= 0.5)


def score(docs: DataFrame, field: LineField, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, score, predicted of every row."""
    common.prepare(docs.sparkSession)
    shared = common.broadcast(docs.sparkSession, field)

    @F.arrow_udf("double")
    def of(texts: pa.Array) -> pa.Array:
        common.entering()
        return pa.array(shared.value.score(common.utf8(texts)) if len(texts) else [], type=pa.float64())

    scored = docs.select(F.col(id_col).alias("doc_id"), of(F.col(text_col).cast("string")).alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= GOOD_FROM).cast("int"))
