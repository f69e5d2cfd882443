"""Toxicity by the nearest labelled examples under exact TF-IDF cosine.

Examples are a bounded sample of labelled documents. All their words are terms; since insults are inflected, so are beginnings of
longer words, marked by a star, that speak of toxic documents. A term weighs (1 + log of its count) times its inverse document
frequency times a factor for how surely it does: the square of the lower bound of its log odds between the labels, and a floor, so
that no word is without weight. Unit vectors of the examples lie in an inverted index cut into blocks of examples, each with its largest
weight per term: the product with a query's weights bounds all cosines of a block, so blocks are visited from the highest bound
until the bound falls below the k-th best cosine found. That is exact. The k nearest vote with weights falling with distance, and
an isotonic fit to leave-one-out votes of the examples turns votes into probabilities.

Defined results: a text that shares no term with the examples (null and empty ones too) gets the rate of toxic examples and has
no evidence; neighbours tie by the smaller id; with no labelled example every score is 0; repeated rows give repeated results;
texts of any length are read whole; an empty table gives no rows; columns beside the keys are ignored. Labels, lang, source and
ids are no inputs of a score.
"""

from __future__ import annotations

from collections import Counter
from itertools import chain

import numpy as np
from pyspark.sql import DataFrame, functions as F

from dcmine.llm.common import keys_of, shared, text_or_empty, texts_of, tidied, with_text, written
from dcmine.llm.labelled import labelled_sample
from dcmine.llm.license_scan import words_of

#: Labelled documents learned from, and examples that the calibration is fitted on, at most.
SAMPLE_ROWS, CALIBRATION_ROWS = 2_000, 2_000
#: Lengths in bytes of the beginnings of longer words that are terms.
BEGINNINGS = (4, 5, 6)
#: Standard errors below the log odds that its lower bound lies, and the factor of a term that tells nothing.
ERRORS, FLOOR = 2.0, 0.05
NEIGHBOURS, BLOCK, SOFTENING = 15, 128, 0.05
#: Blocks visited in a search's first round, and the factor from a round to the next: the first finds a threshold, the second meets all above it.
VISITS, GROWTH = 2, 8
#: Words whose terms a worker remembers.
REMEMBERED = 200_000


def _ranges(start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """start, start + 1, ... for each range, end to end."""
    out = np.repeat(start - (np.cumsum(count) - count), count)
    out += np.arange(len(out))
    return out


class Index:
    """Postings by term over examples in blocks; a term's postings in one block are an entry with their largest weight.

    Places are in 64 bits, which numpy takes as they are: narrower ones would be converted at each look-up."""

    def __init__(self, ids: np.ndarray, labels: np.ndarray, vectors: list[tuple[np.ndarray, np.ndarray]], terms: int) -> None:
        """vectors: ascending term numbers and their weights, like ones next to each other in the order of the blocks."""
        self.ids, self.labels, self.blocks = ids, labels, -(-len(ids) // BLOCK)
        term = np.concatenate([t for t, _ in vectors])
        place = np.repeat(np.arange(len(ids)), [len(t) for t, _ in vectors])
        order = np.lexsort((place, term))
        term, self.place, self.weight = term[order], place[order], np.concatenate([w for _, w in vectors])[order]
        block = self.place // BLOCK
        new = np.flatnonzero(np.r_[True, (term[1:] != term[:-1]) | (block[1:] != block[:-1])]) if len(term) else np.empty(0, np.int64)
        self.start, self.count, self.block = new, np.diff(np.r_[new, len(term)]), block[new]
        self.most = np.maximum.reduceat(self.weight, new) if len(new) else np.empty(0)
        self.entries = np.searchsorted(term[new], np.arange(terms + 1))

    def nearest(self, terms: np.ndarray, weights: np.ndarray, k: int, without: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Positions and cosines of the k nearest; ties by id. without: a position to leave out."""
        first = self.entries[terms]
        n = self.entries[terms + 1] - first
        entry, weight = _ranges(first, n), np.repeat(weights, n)
        block = self.block.take(entry)
        bound = np.bincount(block, weight * self.most.take(entry), self.blocks)
        order = np.argsort(-bound, kind="stable")
        order = order[bound[order] > 0]
        best_at, best, visits = np.empty(0, np.int64), np.empty(0), VISITS
        while len(order):
            if len(best) >= k:
                order = order[bound[order] >= best[-1] - 1e-12]
            now, order = order[:visits], order[visits:]
            inside = np.zeros(self.blocks, bool)
            inside[now] = True
            own = np.flatnonzero(inside.take(block))
            met = entry.take(own)
            count = self.count.take(met)
            at = _ranges(self.start.take(met), count)
            product = np.repeat(weight.take(own), count)
            product *= self.weight.take(at)
            score = np.bincount(self.place.take(at), product, len(self.ids))
            if without is not None:
                score[without] = 0
            hit = np.flatnonzero(score > (best[-1] - 1e-12 if len(best) >= k else 0))
            best_at, best = np.concatenate((best_at, hit)), np.concatenate((best, score[hit]))
            some = np.lexsort((self.ids[best_at], -np.round(best, 12)))[:k]
            best_at, best, visits = best_at[some], best[some], GROWTH * visits
        return best_at, best


class Model:
    def __init__(self, ids: np.ndarray, labels: np.ndarray, sizes: np.ndarray, terms: np.ndarray, counts: np.ndarray, words: list[bytes]) -> None:
        """Examples: ids and labels; how many terms each has; end to end their terms, as places in the sorted words, and counts."""
        n, toxic = len(ids), int(labels.sum())
        self.prior = (toxic + 0.5) / (n + 1) if n else 0.0
        held = np.bincount(terms, minlength=len(words))
        a = np.bincount(terms, np.repeat(labels, sizes), len(words)) + 0.5
        b, c = held - a + 1, toxic - a + 1
        d = n - toxic - b + 1
        odds = np.log(a * d / (b * c)) - ERRORS * np.sqrt(1 / a + 1 / b + 1 / c + 1 / d)
        kept = (odds > 0) | np.array([not w.endswith(b"*") for w in words], bool)
        nth = np.cumsum(kept) - 1
        self.terms = {w: i for i, w in enumerate(w for w, k in zip(words, kept) if k)}
        self.factor = ((np.log((1 + n) / (1 + held)) + 1) * (FLOOR + np.maximum(0, odds) ** 2))[kept]
        self.index = None
        if self.terms:
            ends, vectors = np.cumsum(sizes), []
            for e, k in zip(ends, sizes):
                own = terms[e - k : e]
                use = kept[own]
                vectors.append(self.vector(nth[own[use]], counts[e - k : e][use].astype(float)))
            held, odds = held[kept], odds[kept]
            common = [int(t[np.argmax(held[t])]) if len(t) else -1 for t, _ in vectors]
            telling = [int(t[np.argmax(w)]) if len(t) and odds[t[np.argmax(w)]] > 0 else -1 for t, w in vectors]
            order = sorted(range(n), key=lambda i: (telling[i], common[i], len(vectors[i][0]), ids[i]))
            vectors = [vectors[i] for i in order]
            self.index = Index(ids[order], labels[order], vectors, len(self.terms))
            self._calibrate(vectors)

    def vector(self, terms: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ascending terms and weights of a unit vector."""
        order = np.argsort(terms)
        weight = (1 + np.log(counts[order])) * self.factor[terms[order]]
        return terms[order], weight / np.sqrt((weight * weight).sum())

    def votes(self, terms: np.ndarray, weights: np.ndarray, without: int | None = None) -> tuple[float, np.ndarray, np.ndarray]:
        at, cosine = self.index.nearest(terms, weights, NEIGHBOURS, without)
        weight = 1 / (SOFTENING + np.maximum(0, 1 - cosine))
        rest = 1 / (SOFTENING + 1)
        return float((weight @ self.index.labels[at] + rest * self.prior) / (weight.sum() + rest)), at, cosine

    def _calibrate(self, vectors: list[tuple[np.ndarray, np.ndarray]]) -> None:
        """Isotonic fit: neighbouring votes are pooled until rates rise with votes; a pool's rate is softened by half a row each way."""
        step = -(-len(vectors) // CALIBRATION_ROWS)
        own = range(0, len(vectors), step)
        vote = np.array([self.votes(*vectors[p], p)[0] for p in own])
        y = self.index.labels[list(own)].astype(float)
        pools: list[list[float]] = []  # toxic, rows, sum of votes
        for k in np.lexsort((y, vote)):
            pools.append([y[k], 1.0, vote[k]])
            while len(pools) > 1 and pools[-2][0] * pools[-1][1] >= pools[-1][0] * pools[-2][1]:
                last = pools.pop()
                pools[-1] = [u + v for u, v in zip(pools[-1], last)]
        self.at = np.array([v / n for _, n, v in pools])
        self.rate = np.maximum.accumulate([(t + 0.5) / (n + 1) for t, n, _ in pools])

    def score(self, terms: np.ndarray, counts: np.ndarray) -> tuple[float, str]:
        """Probability, and the three nearest examples as id:cosine:label."""
        if not len(terms) or self.index is None:
            return self.prior, ""
        vote, at, cosine = self.votes(*self.vector(terms, counts))
        return float(np.interp(vote, self.at, self.rate)), ",".join(f"{self.index.ids[a]}:{c:.4f}:{self.index.labels[a]}" for a, c in zip(at[:3], cosine[:3]))


def terms_of(word: bytes) -> list[bytes]:
    return [word, *(word[:k] + b"*" for k in BEGINNINGS if len(word) > k)]


def term_counts(text: str) -> dict[bytes, int]:
    counts: dict[bytes, int] = {}
    for w, n in Counter(words_of(text)).items():
        for t in terms_of(w):
            counts[t] = counts.get(t, 0) + n
    return counts


class Known(dict):
    """Numbers of the model's terms by word, found at a word's first use and remembered for so many words at most."""

    def __init__(self, terms: dict[bytes, int]) -> None:
        self.terms, self.heads = terms, {t[: BEGINNINGS[0]] for t in terms if t.endswith(b"*")}

    def __missing__(self, word: bytes) -> tuple[int, ...]:
        # Few words begin like a beginning that is a term; the others have one term at most.
        some = terms_of(word) if word[: BEGINNINGS[0]] in self.heads else (word,)
        own = tuple([k for t in some if (k := self.terms.get(t)) is not None])
        if len(self) >= REMEMBERED:
            self.clear()
        self[word] = own
        return own


class Reader:
    """Counts of the model's terms in texts."""

    def __init__(self, terms: dict[bytes, int]) -> None:
        self.known = Known(terms)

    def counts(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """Ascending terms and how often each is there."""
        found = np.fromiter(chain.from_iterable(map(self.known.__getitem__, words_of(text))), np.int64)
        found.sort()
        new = np.flatnonzero(np.diff(found, prepend=-1))
        return found[new], np.diff(new, append=len(found))


def learn(docs: DataFrame, labels: DataFrame, mod: int = 5, held: int = 0, sample_rows: int = SAMPLE_ROWS) -> Model:
    """From the sampled texts, which are counted in tasks; their counts alone come to the driver."""
    import pyarrow as pa

    sample = written(labelled_sample(labels, "toxic", mod, held, sample_rows), "toxic-sample")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).join(F.broadcast(sample), "doc_id")
    rows = rows.select("doc_id", F.least(F.col("y"), F.lit(1)).alias("y"), "text")

    def count(batches):
        for batch in batches:
            out = []
            for i, y, text in zip(*(c.to_pylist() for c in batch.columns)):
                counts = term_counts(text)
                out.append((i, y, list(counts), list(counts.values())))
            i, y, terms, n = zip(*out) if out else ((), (), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(i, pa.int64()), pa.array(y, pa.int32()), pa.array(terms, pa.list_(pa.binary())), pa.array(n, pa.list_(pa.int32()))], names=["doc_id", "y", "terms", "n"])

    found = rows.mapInArrow(tidied(count), "doc_id bigint, y int, terms array<binary>, n array<int>").toArrow().combine_chunks()
    return model_of(found.column("doc_id").to_numpy(), found.column("y").to_numpy(), found.column("terms"), found.column("n"))


def model_of(ids: np.ndarray, labels: np.ndarray, terms, counts) -> Model:
    """From Arrow columns of the examples' terms and counts; examples are taken by id."""
    import pyarrow as pa
    import pyarrow.compute as pc

    sizes = pc.fill_null(pc.list_value_length(terms), 0).to_numpy().astype(np.int64)
    flat = pc.dictionary_encode(pc.list_flatten(terms))
    flat = flat.combine_chunks() if isinstance(flat, pa.ChunkedArray) else flat
    words = flat.dictionary.to_pylist() if len(flat) else []
    place = np.empty(len(words), np.int32)
    place[sorted(range(len(words)), key=words.__getitem__)] = np.arange(len(words), dtype=np.int32)
    code = place[flat.indices.to_numpy()] if len(flat) else np.empty(0, np.int32)
    number = pc.list_flatten(counts).to_numpy()
    order = np.lexsort((labels, ids))
    at = _ranges((np.cumsum(sizes) - sizes)[order], sizes[order])
    return Model(ids[order].astype(np.int64), labels[order].astype(np.int64), sizes[order], code[at], number[at], sorted(words))


def score_documents(docs: DataFrame, model: Model, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keys, score, predicted, evidence."""
    import pyarrow as pa

    load = shared(docs.sparkSession, model)
    ready, kinds = with_text(docs, keys)

    def run(batches):
        learned = load()
        reader = Reader(learned.terms)
        for batch in batches:
            out = [learned.score(*reader.counts(text.as_py())) for text in texts_of(batch)]
            score = [s for s, _ in out]
            made = [pa.array(score, pa.float64()), pa.array([int(s >= 0.5) for s in score], pa.int32()), pa.array([e for _, e in out], pa.string())]
            columns, names = keys_of(batch)
            yield pa.RecordBatch.from_arrays([*columns, *made], names=[*names, "score", "predicted", "evidence"])

    return ready.mapInArrow(tidied(run), f"{kinds}, score double, predicted int, evidence string")
