"""A generalised additive quality model with pairwise interactions.

Shallow regression trees are boosted on the logistic loss, one feature after another in turn, and
summed into one table a feature; then trees on the most telling pairs of features into
one grid a pair. A score is the logistic of the sum of table entries, so scoring is a bin look-up
and an addition for each table. Features are counts and shares over the whole text; no label,
language, source or id is among them.

A null text is an empty one, and is scored. Rows without a label do not train. Without
any label of a kind the score is the share of label 1 (0.5 for no labels). Repeated rows
count as often as they come. Extra columns are ignored, or kept by
``keep`` and ``keep_good``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dualmix.llm.common import crc_fold, hold, mix64, text_bytes, text_slices, word_bounds, word_hashes

#: Labelled rows that train a model, those of the smallest id hashes.
SAMPLE_ROWS = 20_000
THRESHOLD = 0.3
FOLDS = 5
FEATURES = [
    "log_words", "log_bytes", "mean_length", "sd_length", "upper", "digit", "symbol", "mark", "bang", "bar", "feed", "beyond_ascii",
    "distinct_words", "repeats_next", "top_word", "repeated_lines", "short_words", "capital_words", "words_end_in_symbol", "words_a_stop",
]


def _class(chars: str) -> np.ndarray:
    out = np.zeros(256, bool)
    out[[ord(c) for c in chars]] = True
    return out


_UPPER = _class("".join(map(chr, range(0x41, 0x5B))))
_DIGIT = _class("0123456789")
_SYMBOL = _class("#$%&*+/<=>@[\\]^_`{|}~")
_MARK = _class("!\"'(),-.:;?")
_CLASSES = [_UPPER, _DIGIT, _SYMBOL, _MARK, _class("!"), _class("|"), _class("\n"), np.arange(256) >= 0x80]


def _distinct(group: np.ndarray, value: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values in each of ``n`` groups, and how often the most frequent comes."""
    if not len(group):
        return np.zeros(n), np.zeros(n)
    key = np.sort(mix64(value ^ mix64(group.astype(np.uint64))) >> np.uint64(24) | group.astype(np.uint64) << np.uint64(40))
    first = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    of = (key[first] >> np.uint64(40)).astype(np.int64)
    most = np.zeros(n)
    np.maximum.at(most, of, np.diff(np.append(first, len(key))))
    return np.bincount(of, minlength=n).astype(float), most


def features(texts: pa.Array) -> np.ndarray:
    """Rows of FEATURES for each text."""
    data, off = text_bytes(texts)
    n, size = len(off) - 1, np.diff(off)
    per_byte = np.maximum(size, 1)
    shares = []
    for kind in _CLASSES:
        total = np.append(0, np.cumsum(kind[data], dtype=np.int64))
        shares.append((total[off[1:]] - total[off[:-1]]) / per_byte)
    starts, ends, first = word_bounds(data, off)
    count = np.diff(first)
    words = np.maximum(count, 1)
    of = np.repeat(np.arange(n), count)
    length = (ends - starts).astype(float)

    def per_word(x: np.ndarray) -> np.ndarray:
        return np.bincount(of, x, minlength=n) / words

    mean = per_word(length)
    hashes = word_hashes(data, starts, ends)
    again = np.append(False, (hashes[1:] == hashes[:-1]) & (of[1:] == of[:-1])) if len(of) else np.zeros(0, bool)
    distinct, top = _distinct(of, hashes, n)
    cut = np.flatnonzero(data == 0x0A) if len(data) else np.zeros(0, np.int64)
    begin = np.unique(np.concatenate([off[:-1][size > 0], cut + 1]))
    begin = begin[begin < len(data)]
    line_of = np.searchsorted(off, begin, "right") - 1
    stop = np.append(begin[1:], len(data))
    stop = stop - (data[stop - 1] == 0x0A) if len(begin) else stop
    full = stop > begin
    lines = np.bincount(line_of[full], minlength=n)
    kinds, _ = _distinct(line_of[full], word_hashes(data, begin[full], stop[full]), n)
    tail = data[ends - 1] if len(ends) else np.zeros(0, np.uint8)
    head = data[starts] if len(starts) else tail
    return np.stack(
        [
            np.log1p(count), np.log1p(size), mean, np.sqrt(np.maximum(per_word(length**2) - mean**2, 0)), *shares,
            distinct / words, per_word(again), top / words, 1 - kinds / np.maximum(lines, 1), per_word(length <= 3), per_word(_UPPER[head]), per_word(_SYMBOL[tail]), count / (1 + per_word(tail == 0x2E) * words),
        ],
        1,
    )


@dataclass
class Model:
    prior: float = 0.0
    edges: list[np.ndarray] = field(default_factory=list)
    tables: list[np.ndarray] = field(default_factory=list)
    pairs: list[tuple[int, int]] = field(default_factory=list)
    #: For each feature, the coarse cell of a fine bin.
    coarse: list[np.ndarray] = field(default_factory=list)
    grids: list[np.ndarray] = field(default_factory=list)

    def bins(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], "right") for j, e in enumerate(self.edges)], 1) if self.edges else np.zeros((len(x), 0), int)

    def margin(self, x: np.ndarray) -> np.ndarray:
        b = self.bins(x)
        out = np.full(len(x), self.prior)
        for j, t in enumerate(self.tables):
            out += t[b[:, j]]
        for (i, j), g in zip(self.pairs, self.grids):
            out += g[self.coarse[i][b[:, i]], self.coarse[j][b[:, j]]]
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(x), -35, 35)))


def _gain(g: np.ndarray, h: np.ndarray, lam: float) -> np.ndarray:
    return g * g / (h + lam)


def _tree(g: np.ndarray, h: np.ndarray, depth: int, lam: float) -> np.ndarray:
    """Leaf values by bin of a tree on one ordered feature."""
    cg, ch = np.cumsum(g), np.cumsum(h)
    if depth and len(g) > 1:
        lg, lh = cg[:-1], ch[:-1]
        gains = _gain(lg, lh, lam) + _gain(cg[-1] - lg, ch[-1] - lh, lam) - _gain(cg[-1], ch[-1], lam)
        at = int(np.argmax(gains))
        if gains[at] > 1e-9:
            return np.concatenate([_tree(g[: at + 1], h[: at + 1], depth - 1, lam), _tree(g[at + 1 :], h[at + 1 :], depth - 1, lam)])
    return np.full(len(g), cg[-1] / (ch[-1] + lam))


def _cross(g: np.ndarray, h: np.ndarray, lam: float) -> tuple[float, np.ndarray]:
    """The best split of a grid by one cut on each axis: its gain over no split, and the cells' values."""
    cg, ch = g.cumsum(0).cumsum(1), h.cumsum(0).cumsum(1)
    best, values = 0.0, np.zeros_like(g)
    for a in range(g.shape[0] - 1):
        for b in range(g.shape[1] - 1):
            quarters = []
            for c in (cg, ch):
                q = c[a, b], c[a, -1] - c[a, b], c[-1, b] - c[a, b], c[-1, -1] - c[a, -1] - c[-1, b] + c[a, b]
                quarters.append(np.array(q))
            gain = float(_gain(*quarters, lam).sum() - _gain(cg[-1, -1], ch[-1, -1], lam))
            if gain > best:
                leaf = quarters[0] / (quarters[1] + lam)
                best, values = gain, np.where(np.arange(g.shape[0])[:, None] <= a, np.where(np.arange(g.shape[1]) <= b, leaf[0], leaf[1]), np.where(np.arange(g.shape[1]) <= b, leaf[2], leaf[3]))
    return best, values


def fit(x: np.ndarray, y: np.ndarray, bins: int = 64, cells: int = 8, rounds: int = 60, pair_rounds: int = 8, n_pairs: int = 8, rate: float = 0.15, depth: int = 2, lam: float = 2.0) -> Model:
    if not len(y):
        return Model()
    share = (y.sum() + 0.5) / (len(y) + 1)
    model = Model(float(np.log(share / (1 - share))))
    if y.min() == y.max():
        return model
    for j in range(x.shape[1]):
        e = np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1]))
        model.edges.append(e)
        model.tables.append(np.zeros(len(e) + 1))
    b = model.bins(x)
    margin = np.full(len(y), model.prior)

    def slopes() -> tuple[np.ndarray, np.ndarray]:
        p = 1 / (1 + np.exp(-margin))
        return y - p, p * (1 - p)

    for _ in range(rounds):
        for j, t in enumerate(model.tables):
            g, h = slopes()
            step = rate * _tree(np.bincount(b[:, j], g, len(t)), np.bincount(b[:, j], h, len(t)), depth, lam)
            t += step
            margin += step[b[:, j]]
    for j, t in enumerate(model.tables):
        total = np.cumsum(np.bincount(b[:, j], minlength=len(t)))
        model.coarse.append(np.minimum(cells * np.append(0, total[:-1]) // len(y), cells - 1))
    g, h = slopes()

    def grid(i: int, j: int, w: np.ndarray) -> np.ndarray:
        return np.bincount(model.coarse[i][b[:, i]] * cells + model.coarse[j][b[:, j]], w, cells * cells).reshape(cells, cells)

    every = [(i, j) for i in range(x.shape[1]) for j in range(i)]
    ranked = sorted(every, key=lambda p: -_cross(grid(*p, g), grid(*p, h), lam)[0])
    model.pairs = ranked[:n_pairs]
    model.grids = [np.zeros((cells, cells)) for _ in model.pairs]
    for _ in range(pair_rounds):
        for (i, j), t in zip(model.pairs, model.grids):
            g, h = slopes()
            step = rate * _cross(grid(i, j, g), grid(i, j, h), lam)[1]
            t += step
            margin += step[model.coarse[i][b[:, i]], model.coarse[j][b[:, j]]]
    return model


def train(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS, label: str = "quality", **settings: object) -> Model:
    """Fit on at most ``rows`` labelled rows outside the held-out fold."""
    usable = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & (crc_fold("doc_id") % FOLDS != 0))
    sample = usable.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("_y")).orderBy(F.xxhash64("doc_id"), "doc_id", "_y").limit(rows)
    joined = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(sample), "doc_id")  # of ``rows`` rows at most

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hold("quality")
        for batch in batches:
            for part in text_slices(batch):
                x = features(part.column("text"))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("_y"), pa.array(list(x), pa.list_(pa.float64()))], names=["doc_id", "_y", "x"])

    got = joined.mapInArrow(run, "doc_id long, _y int, x array<double>").toArrow().sort_by([("doc_id", "ascending"), ("_y", "ascending")])
    if not got.num_rows:
        return Model()
    x = got["x"].combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(got.num_rows, -1)
    return fit(x, got["_y"].to_numpy().astype(float), **settings)


def score(docs: DataFrame, model: Model, keep: list[str] | None = None) -> DataFrame:
    """``docs`` columns in ``keep`` (doc_id alone by default) and ``score``."""
    keep = keep or ["doc_id"]
    given = docs.sparkSession.sparkContext.broadcast(model)
    source = docs.select(*dict.fromkeys([*keep, "text"]))
    out = source.select(*keep).schema.add("score", "double")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hold("quality")
        for batch in batches:
            for part in text_slices(batch):
                s = given.value.score(features(part.column("text")))
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in keep), pa.array(s)], names=[*keep, "score"])

    return source.mapInArrow(run, out)


def keep_good(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` whose texts score ``threshold`` or more, as they are."""
    given = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hold("quality")
        for batch in batches:
            for part in text_slices(batch):
                yield part.filter(pa.array(given.value.score(features(part.column(at))) >= threshold))

    return docs.mapInArrow(run, docs.schema)


def predict(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, whether it is held out, score and predicted label of every document."""
    scored = score(docs, train(docs, labels))
    return scored.select("doc_id", F.coalesce(crc_fold("doc_id") % FOLDS == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
