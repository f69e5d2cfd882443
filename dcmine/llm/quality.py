"""Text quality by a generalised additive model with pairwise interactions.

Each document is measured once (shape, repetition and character mix). From a bounded sample of labelled rows, quantile
bins are cut and small trees are boosted on one feature after another in a cycle, each tree adding to that feature's
lookup table; then the pairs of features with the largest gain on what is left get tables of their own in the same way.
A score is the logistic of the intercept plus one table entry per feature and pair: vectorised additions over bins.

Defined results: null texts are measured as empty ones, which have a score like any other; with no labelled row, or with
labels of one value, the score is the softened rate of label 1; repeated rows give repeated results; an empty table gives
no rows; texts of any length are measured whole; columns beside the keys are ignored. Labels, lang, source and ids are no inputs of a
score.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from dcmine.llm.common import shared, with_text, written
from dcmine.llm.labelled import labelled_sample

#: Labelled rows learned from at most.
SAMPLE_ROWS = 20_000
BINS, PAIR_BINS, PAIRS, ROUNDS, PAIR_ROUNDS, RATE, PATIENCE = 32, 8, 8, 300, 80, 0.1, 25

FEATURES = (
    "log_bytes", "log_words", "word_bytes", "long_words", "upper", "digit", "non_ascii", "comma_stop", "mark", "symbol", "pipe", "blank",
    "lines_per_word", "distinct_words", "top_word", "repeated_next", "repeated_lines", "capital_words", "stop_words",
)


def _share(values) -> np.ndarray:
    mask = np.zeros(256, bool)
    mask[list(values)] = True
    return mask


_MASKS = np.stack([
    _share(range(65, 91)), _share(range(48, 58)), _share(range(128, 256)), _share(b",."), _share(b"!?"), _share(b"#$%&*@^~<>{}[]\\/_=+"), _share(b"|"), _share(b" \t\n\r\x0b\x0c"),
]).astype(float)


def measure(text: str) -> list[float]:
    raw = text.encode("utf-8", "surrogatepass")
    n = len(raw)
    mix = _MASKS @ np.bincount(np.frombuffer(raw, np.uint8), minlength=256) / max(1, n)
    words = raw.split()
    m = len(words)
    counts = Counter(words)
    lines = [x for x in raw.split(b"\n") if x]
    lengths = list(map(len, words))
    some = max(1, m)
    return [
        np.log1p(n), np.log1p(m), sum(lengths) / some, sum(x > 12 for x in lengths) / some, *mix, len(lines) / some, len(counts) / some,
        max(counts.values(), default=0) / some, sum(a == b for a, b in zip(words, words[1:])) / some,
        1 - len(set(lines)) / len(lines) if lines else 0.0, sum(map(bytes.istitle, words)) / some, sum(x <= 3 for x in lengths) / some,
    ]


def measured(docs: DataFrame, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keys, f array<double>: one pass over the texts, written, since learning and scoring read it."""
    import pyarrow as pa

    ready, kinds = with_text(docs, keys)

    def run(batches):
        for batch in batches:
            rows = [measure(t.as_py()) for t in batch.column(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(rows, pa.list_(pa.float64()))], names=[*batch.schema.names[:-1], "f"])

    return written(ready.mapInArrow(run, f"{kinds}, f array<double>"), "quality-measures")


class Model:
    """cuts: bin edges per feature; tables: contributions per bin; pairs: (feature, feature, table over coarse bins)."""

    def __init__(self, x: np.ndarray, y: np.ndarray) -> None:
        self.intercept = float(np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)))
        self.cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, BINS + 1)[1:-1])) for j in range(x.shape[1])] if len(x) else []
        self.tables = [np.zeros(len(c) + 1) for c in self.cuts]
        self.pairs: list[tuple[int, int, np.ndarray]] = []
        self.coarse = [np.zeros(len(c) + 1, np.int64) for c in self.cuts]
        if len(x) and 0 < y.sum() < len(y):
            self._fit(x, y.astype(float))

    def bins(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(c, x[:, j], side="right") for j, c in enumerate(self.cuts)], 1)

    def _fit(self, x: np.ndarray, y: np.ndarray) -> None:
        bins = self.bins(x)
        for j, table in enumerate(self.tables):
            held = np.bincount(bins[:, j], minlength=len(table))
            self.coarse[j] = np.minimum((np.cumsum(held) - held) * PAIR_BINS // max(1, len(x)), PAIR_BINS - 1)
        check = np.arange(len(x)) % 7 == 3  # rows come in hash order
        train = ~check
        singles = [(bins[:, j], self.tables[j], lambda g, h: _line_tree(g, h)) for j in range(len(self.tables))]
        raw = self._boost(singles, np.full(len(x), self.intercept), y, train, check, ROUNDS)
        left = y - _logistic(raw)
        coarse = np.stack([self.coarse[j][bins[:, j]] for j in range(len(self.tables))], 1)
        gains = []
        for i in range(coarse.shape[1]):
            for j in range(i):
                cell = coarse[train, i] * PAIR_BINS + coarse[train, j]
                g, n = np.bincount(cell, left[train], PAIR_BINS**2), np.bincount(cell, minlength=PAIR_BINS**2)
                gains.append((float((g * g / (n + 20)).sum()), i, j))
        for _, i, j in sorted(gains, reverse=True)[:PAIRS]:
            self.pairs.append((i, j, np.zeros(PAIR_BINS**2)))
        doubles = [(coarse[:, i] * PAIR_BINS + coarse[:, j], t, lambda g, h: _grid_tree(g, h)) for i, j, t in self.pairs]
        self._boost(doubles, raw, y, train, check, PAIR_ROUNDS)

    @staticmethod
    def _boost(parts, raw, y, train, check, rounds):
        """Cycles over the parts; goes back to the tables of the least loss on the check rows."""
        raw = raw.copy()
        best, kept, since = _loss(raw[check], y[check]), [t.copy() for _, t, _ in parts], 0
        for _ in range(rounds):
            for cell, table, tree in parts:
                p = _logistic(raw)
                g = np.bincount(cell[train], (y - p)[train], len(table))
                h = np.bincount(cell[train], (p * (1 - p))[train], len(table))
                add = RATE * tree(g, h)
                table += add
                raw += add[cell]
            loss = _loss(raw[check], y[check])
            if loss < best - 1e-6:
                best, kept, since = loss, [t.copy() for _, t, _ in parts], 0
            else:
                since += 1
                if since >= PATIENCE:
                    break
        for (cell, table, _), old in zip(parts, kept):
            raw += (old - table)[cell]
            table[:] = old
        return raw

    def score(self, x: np.ndarray) -> np.ndarray:
        raw = np.full(len(x), self.intercept)
        if self.cuts and len(x):
            bins = self.bins(x)
            for j, table in enumerate(self.tables):
                raw += table[bins[:, j]]
            for i, j, table in self.pairs:
                raw += table[self.coarse[i][bins[:, i]] * PAIR_BINS + self.coarse[j][bins[:, j]]]
        return _logistic(raw)


def _logistic(raw: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(raw, -30, 30)))


def _loss(raw: np.ndarray, y: np.ndarray) -> float:
    return float(np.mean(np.log1p(np.exp(-np.abs(raw))) + np.maximum(raw, 0) - y * raw)) if len(y) else 0.0


def _leaf(g: float, h: float) -> float:
    return float(np.clip(g / (h + 1.0), -4, 4))


def _split(g: np.ndarray, h: np.ndarray) -> int | None:
    """Bin after which a cut gains most."""
    if len(g) < 2:
        return None
    gl, hl = np.cumsum(g)[:-1], np.cumsum(h)[:-1]
    gain = gl**2 / (hl + 1) + (g.sum() - gl) ** 2 / (h.sum() - hl + 1) - g.sum() ** 2 / (h.sum() + 1)
    at = int(gain.argmax())
    return at + 1 if gain[at] > 1e-9 else None


def _line_tree(g: np.ndarray, h: np.ndarray) -> np.ndarray:
    """A tree of depth two over ordered bins."""
    out = np.empty(len(g))
    cut = _split(g, h)
    for s, e in ((0, len(g)),) if cut is None else ((0, cut), (cut, len(g))):
        inner = None if cut is None else _split(g[s:e], h[s:e])
        for a, b in ((s, e),) if inner is None else ((s, s + inner), (s + inner, e)):
            out[a:b] = _leaf(g[a:b].sum(), h[a:b].sum())
    return out


def _grid_tree(g: np.ndarray, h: np.ndarray) -> np.ndarray:
    """One cut along an axis, then one along the other in each half."""
    g, h = g.reshape(PAIR_BINS, PAIR_BINS), h.reshape(PAIR_BINS, PAIR_BINS)
    best, kept = -1.0, np.zeros((PAIR_BINS, PAIR_BINS))
    for turned in (False, True):
        a, b = (g.T, h.T) if turned else (g, h)
        cut = _split(a.sum(1), b.sum(1))
        out, gain = np.zeros_like(kept), 0.0
        for s, e in ((0, PAIR_BINS),) if cut is None else ((0, cut), (cut, PAIR_BINS)):
            inner = _split(a[s:e].sum(0), b[s:e].sum(0))
            for x, y in ((0, PAIR_BINS),) if inner is None else ((0, inner), (inner, PAIR_BINS)):
                out[s:e, x:y] = _leaf(a[s:e, x:y].sum(), b[s:e, x:y].sum())
                gain += a[s:e, x:y].sum() ** 2 / (b[s:e, x:y].sum() + 1)
        if gain > best:
            best, kept = gain, out.T if turned else out
    return kept.ravel()


def learn(measures: DataFrame, labels: DataFrame, mod: int = 3, held: int = 1, sample_rows: int = SAMPLE_ROWS) -> Model:
    """From measures(doc_id, f) of the labelled rows outside the held-out part."""
    sample = labelled_sample(labels, "quality", mod, held, sample_rows)
    rows = measures.join(F.broadcast(sample), "doc_id").select("doc_id", "y", "f", F.xxhash64("doc_id").alias("at")).toPandas()
    rows = rows.sort_values(["at", "doc_id"]).drop_duplicates("doc_id")
    x = np.array(rows["f"].tolist(), float).reshape(len(rows), len(FEATURES))
    return Model(x, np.minimum(rows["y"].to_numpy(float), 1))


def score_measures(measures: DataFrame, model: Model) -> DataFrame:
    """The measures' other columns, score and predicted."""
    load = shared(measures.sparkSession, model)

    @F.pandas_udf("double")
    def score(f: pd.Series) -> pd.Series:
        return pd.Series(load().score(np.array(f.tolist(), float).reshape(len(f), len(FEATURES))))

    scored = measures.select(*(c for c in measures.columns if c != "f"), score("f").alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
