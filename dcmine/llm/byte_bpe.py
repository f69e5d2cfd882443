r"""Byte-level BPE encoding and decoding with vectorised pre-tokenisation.

Texts of a batch are laid end to end as code points and mapped to ten character classes. A nine-state automaton for the
split pattern (contractions, runs of letters, numbers and other characters with one space before, white space) is run
as a scan over the monoid of its transition functions: composing functions is associative, so blocks are scanned side by
side and joined by doubling. Pairs of neighbouring states, with one state of look-ahead, tell where tokens begin. The
slices go through a bounded cache of merged pieces; the offsets of ids and slices are kept for decoding.

Defined results: null text is the empty text and has no ids; repeated rows and ids give repeated results; very long
pieces are merged with a heap in n log n; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import unicodedata
from itertools import product

import numpy as np
from pyspark.sql import DataFrame, SparkSession, functions as F

from dcmine.llm.common import shared, tidied, with_text

#: Code points of Unicode's White_Space property.
WHITE = (*range(9, 14), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)
#: Character classes. CONTRACTED letters end a contraction by themselves (s t m d), OPENING ones go on with e (r v), ELL with itself.
LETTER, CONTRACTED, OPENING, E, ELL, NUMBER, OTHER, APOSTROPHE, SPACE, BLANK = range(10)
#: What a prefix of a text ends with. After FRESH (a text's start or a finished contraction) any character begins a token.
IN_LETTERS, IN_NUMBER, IN_OTHER, QUOTE, QUOTE_OPENING, QUOTE_ELL, FRESH, AT_SPACE, AT_BLANK = range(9)

#: Code points handled, and given out, together.
CHUNK = 1 << 20
#: Code points a lane of the scan covers.
LANE = 128
#: Entries of each of the two generations of a worker's piece cache.
CACHE = 100_000


def class_table() -> np.ndarray:
    out = np.full(0x110000, OTHER, np.uint8)
    for c in range(0x110000):
        kind = unicodedata.category(chr(c))[0]
        if kind in "LN":
            out[c] = LETTER if kind == "L" else NUMBER
    out[list(WHITE)] = BLANK
    for chars, kind in (("stmd", CONTRACTED), ("rv", OPENING), ("e", E), ("l", ELL), ("'", APOSTROPHE), (" ", SPACE)):
        out[[ord(x) for x in chars]] = kind
    return out


def _after(state: int, kind: int) -> int:
    if kind <= ELL:
        if state == QUOTE:
            return {CONTRACTED: FRESH, OPENING: QUOTE_OPENING, ELL: QUOTE_ELL}.get(kind, IN_LETTERS)
        return FRESH if (state, kind) in ((QUOTE_OPENING, E), (QUOTE_ELL, ELL)) else IN_LETTERS
    if kind == APOSTROPHE:
        return IN_OTHER if state in (IN_OTHER, QUOTE, AT_SPACE) else QUOTE
    return {NUMBER: IN_NUMBER, OTHER: IN_OTHER, SPACE: AT_SPACE, BLANK: AT_BLANK}[kind]


class Splitter:
    """Transition functions of the automaton, closed under composition, and the boundary table."""

    def __init__(self) -> None:
        self.classes = class_table()
        states = range(9)
        symbols = [tuple(_after(s, k) for s in states) for k in range(10)]
        symbols += [(_after(FRESH, k),) * 9 for k in range(10)]  # the first character of a text forgets what was before
        known = {tuple(states): 0}
        for f in symbols:
            known.setdefault(f, len(known))
        queue = list(known)
        for f in queue:  # grows while it is walked
            for g in symbols:
                h = tuple(g[x] for x in f)
                if h not in known:
                    known[h] = len(known)
                    queue.append(h)
        self.functions = np.array(list(known), np.uint8)
        n = len(known)
        kind = np.uint8 if n <= 256 else np.uint16
        self.symbol = np.array([known[f] for f in symbols], kind)
        self.composed = np.array([[known[tuple(g[x] for x in f)] for g in known] for f in known], kind)
        begins = np.zeros((9, 9), bool)
        for a, b in product(states, states):
            if b in (AT_SPACE, AT_BLANK):
                begins[a, b] = a not in (AT_SPACE, AT_BLANK)
            elif b == FRESH:
                begins[a, b] = False
            elif b in (IN_LETTERS, QUOTE_OPENING, QUOTE_ELL):
                begins[a, b] = a not in (IN_LETTERS, AT_SPACE, QUOTE_OPENING, QUOTE_ELL)
            elif b == IN_NUMBER:
                begins[a, b] = a not in (IN_NUMBER, AT_SPACE)
            else:
                begins[a, b] = a not in (IN_OTHER, QUOTE, AT_SPACE)
        self.begins = begins

    def states(self, symbols: np.ndarray) -> np.ndarray:
        n = len(symbols)
        lanes = -(-n // LANE)
        padded = np.zeros(lanes * LANE, symbols.dtype)
        padded[:n] = symbols
        columns = np.ascontiguousarray(padded.reshape(lanes, LANE).T)
        flat, width = self.composed.ravel(), self.composed.shape[1]
        prefix = np.empty((LANE, lanes), self.composed.dtype)
        run = self.symbol[columns[0]]
        prefix[0] = run
        for j in range(1, LANE):
            run = flat[run.astype(np.int32) * width + self.symbol[columns[j]]]
            prefix[j] = run
        total = run.copy()
        step = 1
        while step < lanes:
            total[step:] = flat[total[:-step].astype(np.int32) * width + total[step:]]
            step *= 2
        start = np.full(lanes, FRESH, np.uint8)
        start[1:] = self.functions[total[:-1], FRESH]
        return np.ascontiguousarray(self.functions[prefix, start].T).ravel()[:n]

    def split(self, texts: list[str]) -> list[list[int]]:
        """For each text the starts of its pieces, and its length at the end."""
        lengths = np.array([len(t) for t in texts])
        points = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
        ends = np.cumsum(lengths)
        if not len(points):
            return [[0] for _ in texts]
        symbols = self.classes[points]
        first = (ends - lengths)[lengths > 0]
        symbols[first] += 10
        state = self.states(symbols)
        begin = np.empty(len(state), bool)
        begin[1:] = self.begins[state[:-1], state[1:]]
        blank = state >= AT_SPACE
        last = np.zeros(len(state), bool)
        last[ends[lengths > 0] - 1] = True
        # The last white space before another character begins a token; at a text's end the whole run is one.
        begin[:-1] |= blank[:-1] & ~blank[1:] & ~last[:-1]
        # Letters after an apostrophe belong to it if the next one completes a contraction.
        half = np.flatnonzero((state == QUOTE_OPENING) | (state == QUOTE_ELL))
        inner = half[~last[half]]
        begin[half] = True
        begin[inner[state[inner + 1] == FRESH]] = False
        begin[first] = True
        starts = np.flatnonzero(begin)
        cut = np.searchsorted(starts, np.r_[0, ends])
        return [[*(starts[cut[i] : cut[i + 1]] - (ends[i] - lengths[i])).tolist(), int(lengths[i])] for i in range(len(texts))]


def merge_piece(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Merges the neighbouring pair of lowest rank, leftmost first, until none is known."""
    if piece in ranks:
        return [ranks[piece]]
    if len(piece) > 48:
        return _merge_long(piece, ranks)
    parts = [piece[i : i + 1] for i in range(len(piece))]
    known = ranks.get
    pairs = [known(a + b, 1 << 30) for a, b in zip(parts, parts[1:])]
    while pairs and (low := min(pairs)) < 1 << 30:
        i = pairs.index(low)
        parts[i : i + 2] = [parts[i] + parts[i + 1]]
        del pairs[i]
        if i:
            pairs[i - 1] = known(parts[i - 1] + parts[i], 1 << 30)
        if i < len(pairs):
            pairs[i] = known(parts[i] + parts[i + 1], 1 << 30)
    return [ranks[p] for p in parts]


def _merge_long(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    n = len(piece)
    end, before = list(range(1, n + 1)), list(range(-1, n - 1))
    heap = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
    heapq.heapify(heap)
    alive = [True] * n
    while heap:
        _, i, stop = heapq.heappop(heap)
        j = end[i]
        if not alive[i] or j >= n or end[j] != stop:
            continue
        alive[j] = False
        end[i] = stop
        if stop < n:
            before[stop] = i
            if (r := ranks.get(piece[i : end[stop]])) is not None:
                heapq.heappush(heap, (r, i, end[stop]))
        if (h := before[i]) >= 0 and (r := ranks.get(piece[h:stop])) is not None:
            heapq.heappush(heap, (r, h, stop))
    out, i = [], 0
    while i < n:
        out.append(ranks[piece[i : end[i]]])
        i = end[i]
    return out


class PieceCache(dict):
    """Piece -> its ids as little-endian 32-bit bytes, in two generations of bounded size."""

    def __init__(self, ranks: dict[bytes, int]) -> None:
        self.ranks, self.older = ranks, {}

    def __missing__(self, piece: str) -> bytes:
        found = self.older.get(piece)
        if found is None:
            found = np.array(merge_piece(piece.encode("utf-8", "surrogatepass"), self.ranks), "<u4").tobytes()
        if len(self) >= CACHE:
            self.older = dict(self)
            self.clear()
        if len(piece) <= 256:
            self[piece] = found
        return found


def load_ranks(path: str) -> dict[bytes, int]:
    """Reads a vocabulary of base64 tokens and ranks, on the driver."""
    with open(path, "rb") as lines:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}


def token_bytes(ranks: dict[bytes, int]) -> list[bytes]:
    out = [b""] * (max(ranks.values()) + 1)
    for token, rank in ranks.items():
        out[rank] = token
    return out


def decode(ids: np.ndarray, tokens: list[bytes]) -> bytes:
    return b"".join(map(tokens.__getitem__, ids.tolist()))


def row_ranges(texts):
    """Ranges of an Arrow string column that hold about CHUNK bytes each, and a row at least."""
    import pyarrow.compute as pc

    ends = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False).astype(np.int64))
    at = 0
    while at < len(ends):
        to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + CHUNK, side="right")))
        yield at, to
        at = to


def encode_texts(texts: list[str], splitter: Splitter, cache: PieceCache):
    """For each text: its ids as bytes, the piece starts in code points, and each piece's bytes of ids."""
    look = cache.__getitem__
    for t, starts in zip(texts, splitter.split(texts)):
        coded = [look(t[a:b]) for a, b in zip(starts, starts[1:])]
        yield b"".join(coded), starts, coded


def encode_documents(docs: DataFrame, vocabulary: str, outputs: str = "ids", keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keys and n_tokens, then for outputs "ids": ids array<int>, piece_points and piece_ids (offsets of each piece in
    code points and ids); for "digests": SHA-256 of the ids as little-endian 32-bit integers and of the decoded bytes."""
    import pyarrow as pa

    spark = docs.sparkSession
    load = shared(spark, (load_ranks(vocabulary), Splitter()))
    ready, kinds = with_text(docs, keys)
    more = "ids array<int>, piece_points array<int>, piece_ids array<int>" if outputs == "ids" else "ids_sha256 string, decoded_sha256 string"

    def encode(batches):
        ranks, splitter = load()
        cache, tokens = PieceCache(ranks), token_bytes(ranks)
        for whole in batches:
            for at, to in row_ranges(whole.column(whole.num_columns - 1)):
                yield encode_part(whole.slice(at, to - at), splitter, cache, tokens)

    def encode_part(batch, splitter, cache, tokens):
        counts, made = [], ([], [], [])
        for coded, starts, pieces in encode_texts(batch.column(batch.num_columns - 1).to_pylist(), splitter, cache):
            ids = np.frombuffer(coded, "<u4")
            counts.append(len(ids))
            if outputs == "ids":
                made[0].append(ids.astype(np.int32))
                made[1].append(np.array(starts[:-1], np.int32))
                made[2].append(np.cumsum([0, *(len(p) // 4 for p in pieces[:-1])], dtype=np.int32) if pieces else np.empty(0, np.int32))
            else:
                made[0].append(hashlib.sha256(coded).hexdigest())
                made[1].append(hashlib.sha256(decode(ids, tokens)).hexdigest())
        columns = [*batch.columns[:-1], pa.array(counts, pa.int64())]
        names = [*batch.schema.names[:-1], "n_tokens"]
        if outputs == "ids":
            columns += [pa.array(m, pa.list_(pa.int32())) for m in made]
            names += ["ids", "piece_points", "piece_ids"]
        else:
            columns += [pa.array(m, pa.string()) for m in made[:2]]
            names += ["ids_sha256", "decoded_sha256"]
        return pa.RecordBatch.from_arrays(columns, names=names)

    return ready.mapInArrow(tidied(encode), f"{kinds}, n_tokens bigint, {more}")


def decode_documents(encoded: DataFrame, vocabulary: str) -> DataFrame:
    """doc_id, text from doc_id, ids. Bytes that aren't UTF-8 (of ids that no encoder made) become replacement characters."""
    spark: SparkSession = encoded.sparkSession
    shared = spark.sparkContext.broadcast(token_bytes(load_ranks(vocabulary)))

    @F.pandas_udf("string")
    def text_of(ids):
        tokens = shared.value
        return ids.map(lambda x: decode(np.asarray(x), tokens).decode("utf-8", "replace"))

    return encoded.select("doc_id", text_of("ids").alias("text"))
