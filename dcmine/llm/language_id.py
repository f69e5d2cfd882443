"""Language identification by cross-parsing entropy.

For each language labelled text is put into a suffix automaton. A text is parsed greedily into the longest phrases that
occur in a language's text; the number of phrases times the logarithm of that text's length, over the text's length,
estimates its cross entropy. The language of least cost wins, ties go to the smaller name. Texts are cut into segments of
SEGMENT symbols (each parsed from a fresh start) so that all segments of a batch walk the automata side by side.

Symbols are lower-cased letters; everything between letters is one separator. Defined results: `und` and score 0 for
null texts, texts without a letter, or if nothing could be learned; repeated rows give repeated results; an empty table
gives no rows; columns beside the keys are ignored. score is the share of the second best cost in the sum of the best two: 0.5 for a tie, nearer 1 the clearer.

Learning is bounded: of each language at most SAMPLE_ROWS documents (least hash of the id) and SAMPLE_POINTS symbols, of each
document its first ones, as many as of the others where it has them. More than LANGUAGES languages are an error.
"""

from __future__ import annotations

import math
import unicodedata

import numpy as np
from pyspark.sql import DataFrame, Window, functions as F

from dcmine.llm.common import shared, with_text

#: Documents learned from for each language, symbols of them for each language, and languages at most.
SAMPLE_ROWS, SAMPLE_POINTS, LANGUAGES = 40, 24_000, 200
SEGMENT = 256
CHUNK = 1 << 20


class Alphabet:
    """Code point -> symbol: 0 separator, 1 letters not learned, 2 no symbol (padding), then the letters learned."""

    def __init__(self, texts: list[str]) -> None:
        letters = sorted({c for t in texts for c in t if c.isalpha()})
        self.size = 3 + len(letters)
        self.known = {ord(c): i for i, c in enumerate(letters, 3)}

    def table(self) -> np.ndarray:
        out = np.zeros(0x110000, np.uint16)
        for c in range(0x110000):
            if unicodedata.category(chr(c))[0] == "L":
                out[c] = 1
        out[list(self.known)] = list(self.known.values())
        return out


def symbols(texts: list[str], table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols of all texts end to end with runs of separators as one, and how many each text has."""
    lowered = [t.lower() for t in texts]
    lengths = np.array([len(t) for t in lowered], np.int64)
    out = table[np.frombuffer("".join(lowered).encode("utf-32-le", "surrogatepass"), np.uint32)]
    keep = np.ones(len(out), bool)
    keep[1:] = (out[1:] != 0) | (out[:-1] != 0)
    owner = np.repeat(np.arange(len(texts)), lengths)
    first = np.cumsum(lengths)[:-1]
    keep[first[first < len(out)]] = True
    return out[keep], np.bincount(owner[keep], minlength=len(texts))


def suffix_automaton(text: list[int]) -> list[dict[int, int]]:
    arcs, link, longest = [{}], [-1], [0]
    last = 0
    for c in text:
        new = len(arcs)
        arcs.append({})
        longest.append(longest[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in arcs[p]:
            arcs[p][c] = new
            p = link[p]
        if p >= 0:
            q = arcs[p][c]
            if longest[p] + 1 == longest[q]:
                link[new] = q
            else:
                twin = len(arcs)
                arcs.append(dict(arcs[q]))
                longest.append(longest[p] + 1)
                link.append(link[q])
                while p >= 0 and arcs[p].get(c) == q:
                    arcs[p][c] = twin
                    p = link[p]
                link[q] = link[new] = twin
        last = new
    return arcs


def parse_table(text: list[int], size: int) -> np.ndarray:
    """step[state * size + symbol] = 4 * next state + phrases that end: one if the phrase can't go on, one more if the symbol is in no phrase."""
    arcs = suffix_automaton(text)
    target = np.full((len(arcs), size), -1, np.int64)
    for s, out in enumerate(arcs):
        for c, t in out.items():
            target[s, c] = t
    root = target[0]
    step = np.where(target >= 0, target * 4, np.where(root >= 0, root * 4 + 1, 2)[None])
    step[0] = np.where(root >= 0, root * 4, 1)
    step[:, 2] = np.arange(len(arcs)) * 4  # padding
    return step.astype(np.int32).ravel()


def phrase_counts(symbols_: np.ndarray, counts: np.ndarray, tables: list[np.ndarray], size: int) -> np.ndarray:
    """texts x languages numbers of phrases."""
    segments = -(-counts // SEGMENT)
    lanes = int(segments.sum())
    if not lanes:
        return np.zeros((len(counts), len(tables)), np.int64)
    offset = np.cumsum(counts) - counts
    lane_text = np.repeat(np.arange(len(counts)), segments)
    within = np.arange(len(symbols_)) - np.repeat(offset, counts)
    lane_start = np.cumsum(segments) - segments
    laid = np.full((SEGMENT, lanes), 2, np.int32)
    laid[within % SEGMENT, np.repeat(lane_start, counts) + within // SEGMENT] = symbols_
    out = np.zeros((len(counts), len(tables)), np.int64)
    for k, table in enumerate(tables):
        state, ended = np.zeros(lanes, np.int32), np.zeros(lanes, np.int32)
        for row in laid:
            got = table[state * size + row]
            ended += got & 3
            state = got >> 2
        out[:, k] = np.bincount(lane_text, weights=ended + (state > 0), minlength=len(counts)).astype(np.int64)
    return out


def shares(counts: np.ndarray, most: int) -> np.ndarray:
    """How much of each text is taken so that all together have `most` symbols: as even as their lengths allow."""
    out, left = np.zeros(len(counts), np.int64), most
    for nth, k in enumerate(np.argsort(counts, kind="stable")):
        out[k] = min(int(counts[k]), left // (len(counts) - nth))
        left -= out[k]
    return out


class Model:
    def __init__(self, samples: list[tuple[str, list[str]]]) -> None:
        """samples: language and its texts, in the order they're learned."""
        self.alphabet = Alphabet([t.lower() for _, texts in samples for t in texts])
        self.table = table = self.alphabet.table()
        self.languages, self.tables, self.bits = [], [], []
        for language, texts in sorted(samples):
            own, counts = symbols(texts, table)
            ends = np.cumsum(counts)
            own = np.concatenate([own[e - c : e - c + k] for e, c, k in zip(ends, counts, shares(counts, SAMPLE_POINTS))]) if len(own) else own
            if (own > 1).any():
                self.languages.append(language)
                self.tables.append(parse_table(own.tolist(), self.alphabet.size))
                self.bits.append(math.log2(len(own) + 1))

    def predict(self, texts: list[str | None]) -> list[tuple[str, float]]:
        known = ["" if t is None else t for t in texts]
        found, counts = symbols(known, self.table)
        lettered = np.bincount(np.repeat(np.arange(len(known)), counts), weights=found > 0, minlength=len(known)) > 0
        if not self.languages:
            return [("und", 0.0)] * len(texts)
        costs = phrase_counts(found, counts, self.tables, self.alphabet.size) * np.array(self.bits)
        best = costs.argmin(1)
        ordered = np.sort(costs, 1)
        second = ordered[:, 1] if costs.shape[1] > 1 else ordered[:, 0]
        return [(self.languages[b], float(s / (f + s)) if f + s else 0.5) if ok else ("und", 0.0) for b, f, s, ok in zip(best, ordered[:, 0], second, lettered)]


def learn(docs: DataFrame) -> Model:
    """From docs(doc_id, text, lang): null languages and texts without letters teach nothing."""
    able = docs.where(F.col("lang").isNotNull() & F.col("text").rlike(r"\p{L}"))
    order = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")
    chosen = able.select("doc_id", "lang").withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= SAMPLE_ROWS)
    chosen = chosen.groupBy("lang").agg(F.sort_array(F.collect_list("doc_id")).alias("ids")).orderBy("lang").limit(LANGUAGES + 1)
    chosen = chosen.select("lang", F.explode("ids").alias("doc_id"))
    letters = F.substring(F.regexp_replace("text", r"\P{L}+", " "), 1, SAMPLE_POINTS)
    rows = docs.join(F.broadcast(chosen), ["doc_id", "lang"], "left_semi").select("lang", "doc_id", letters.alias("text")).toPandas()
    if rows["lang"].nunique() > LANGUAGES:
        raise ValueError(f"more than {LANGUAGES} languages are not told apart")
    rows = rows.drop_duplicates().sort_values(["lang", "doc_id"])
    return Model([(lang, own["text"].tolist()) for lang, own in rows.groupby("lang")])


def identify(docs: DataFrame, model: Model, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keys, lang_pred, score."""
    import pyarrow as pa

    load = shared(docs.sparkSession, model)
    ready, kinds = with_text(docs, keys)

    def run(batches):
        learned = load()
        for batch in batches:
            texts, out, part, size = batch.column(batch.num_columns - 1).to_pylist(), [], [], 0
            for t in texts:
                part.append(t)
                size += len(t or "")
                if size >= CHUNK:
                    out += learned.predict(part)
                    part, size = [], 0
            if part:
                out += learned.predict(part)
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:-1], pa.array([o[0] for o in out], pa.string()), pa.array([o[1] for o in out], pa.float64())], names=[*batch.schema.names[:-1], "lang_pred", "score"]
            )

    return ready.mapInArrow(run, f"{kinds}, lang_pred string, score double")
