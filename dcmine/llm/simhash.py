"""SimHash near-duplicates through an inverted index of positional bytes with count filtering.

A 64-bit fingerprint is eight positional bytes in four blocks of two. Two fingerprints that differ in at most r bits share at
least 8 - r bytes, the guaranteed minimum, and all bytes of 4 - r blocks. The index has a posting for each choice of 4 - r blocks;
where two fingerprints meet, the positional bytes they share are tallied, pairs below the minimum dropped and the rest verified
on the bits. Postings hold distinct fingerprints only. Entries of a list that is too long for pairs are posted once more under
the guaranteed minimum itself, one posting for each choice of 8 - r positions: for r = 2 such a list has at most 65,536 entries
whatever the data, and a long one is probed by the masks of up to r bits in its open bytes. Links are emitted as in-list stars
and joined to components in rounds.

Defined results: null text is the empty text; a text without words has fingerprint zero and links like any other; fewer
words than a shingle make one shingle of all of them; repeated rows give repeated result rows; an empty table gives none. Rows
without an id have the component of their fingerprint, null if no row with an id shares it. Texts of any length are hashed
whole; other columns are ignored, or kept by `keep_representatives`.
"""

from __future__ import annotations

from functools import partial
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window, functions as F

from dcmine.llm.common import text_or_empty, tidied, written
from dcmine.llm.components import components

#: Lists of blocks up to this length are compared pairwise, entries of longer ones posted again; lists of the guaranteed minimum
#: are compared pairwise up to the other length, longer ones by neighbour masks. All of it is exact.
LONGEST_LIST, PAIRWISE = 1024, 64


def word_lists(text: str) -> list[bytes]:
    """Words of the contract: A-Z lowered, split at the six ASCII blanks."""
    return text.encode("utf-8", "surrogatepass").lower().split()


def shingle_hashes(words: list[bytes], size: int, seed: int = 42) -> np.ndarray:
    import xxhash

    if not words:
        return np.empty(0, np.uint64)
    grams = [b" ".join(words)] if len(words) < size else map(b" ".join, zip(*(words[i:] for i in range(size))))
    return np.fromiter(map(partial(xxhash.xxh64_intdigest, seed=seed), grams), np.uint64, max(1, len(words) - size + 1))


def majority_bits(hashes: np.ndarray) -> int:
    """Signed 64-bit integer whose bits are set where over half the hashes have them set."""
    if not len(hashes):
        return 0
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)]
        ones += np.unpackbits(part.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view("<i8")[0])


def fingerprint(text: Column, shingle: int) -> Column:
    @F.pandas_udf("bigint")
    def simhash(texts: pd.Series) -> pd.Series:
        return pd.Series([majority_bits(shingle_hashes(word_lists(t), shingle)) for t in texts], dtype="int64")

    return simhash(text)


def _small_components(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest position reachable from each of n positions over the links a-b."""
    root = np.arange(n)
    while len(a):
        low = np.minimum(root[a], root[b])
        new = root.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        np.minimum.at(new, root[a], low)
        np.minimum.at(new, root[b], low)
        new = new[new]
        if (new == root).all():
            break
        root = new
    return root


def _tallied(x: np.ndarray, bits: int) -> np.ndarray:
    """Which differences leave the guaranteed minimum of shared positional bytes."""
    return (x.view(np.uint8).reshape(-1, 8) == 0).sum(1) >= 8 - bits


def _pairwise(prints: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    i, j = np.triu_indices(len(prints), 1)
    x = prints[i] ^ prints[j]
    able = np.flatnonzero(_tallied(x, bits))
    ok = able[np.bitwise_count(x[able]) <= bits]
    return i[ok], j[ok]


def _probed(prints: np.ndarray, fixed: int, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions linked among distinct fingerprints (uint64, ascending) that agree on the bits of `fixed`."""
    n, a, b = len(prints), [], []
    open_bits = [np.uint64(1 << k) for k in range(64) if not fixed >> k & 1]
    for size in range(1, bits + 1):
        for chosen in combinations(open_bits, size):
            wanted = prints ^ np.bitwise_or.reduce(np.array(chosen))
            at = np.minimum(np.searchsorted(prints, wanted), n - 1)
            hit = np.flatnonzero((prints[at] == wanted) & (wanted > prints))
            a.append(hit)
            b.append(at[hit])
    return np.concatenate(a), np.concatenate(b)


def _block_masks(bits: int) -> list[int]:
    return [sum(0xFFFF << 16 * p for p in kept) for kept in combinations(range(4), 4 - bits)]


def _position_masks(bits: int) -> list[int]:
    return [sum(0xFF << 8 * p for p in kept) for kept in combinations(range(8), 8 - bits)]


def _posted(nodes: DataFrame, masks: list[int]) -> DataFrame:
    signed = [m - (1 << 64) if m >> 63 else m for m in masks]
    keys = F.posexplode(F.array(*(F.col("print").bitwiseAND(F.lit(m)) for m in signed))).alias("choice", "key")
    return nodes.select("node", "print", keys).repartition("choice", "key").sortWithinPartitions("choice", "key")


def _stars(lists: pd.DataFrame, linked) -> pd.DataFrame:
    """Links of whole posting lists, each component of a list as a star. linked(fingerprints, choice): positions linked in a list of
    ascending ones."""
    new, ends = _runs(lists, ["choice", "key"])
    choice, nodes, prints = lists["choice"].values, lists["node"].values, lists["print"].values.astype(np.int64).view(np.uint64)
    a, b = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    for s, e in zip(new[ends - new > 1], ends[ends - new > 1]):
        order = np.argsort(prints[s:e])
        i, j = linked(prints[s:e][order], int(choice[s]))
        if len(i):
            root, ids = _small_components(e - s, i, j), nodes[s:e][order]
            away = np.flatnonzero(root != np.arange(e - s))
            a.append(ids[away])
            b.append(ids[root[away]])
    return pd.DataFrame({"a": np.concatenate(a), "b": np.concatenate(b)})


def _bounded_lists(parts, longest: int):
    """(frame, long): runs of whole lists of at most `longest` entries, and entries of longer ones, which are never held together."""
    rest, running = None, None
    for part in parts:
        if running is not None:
            more = (part[["choice", "key"]] == running).all(axis=1).to_numpy()
            if more.any():
                yield part[more], True
            part = part[~more]
            if not len(part):
                continue
            running = None
        rest = part if rest is None or not len(rest) else pd.concat([rest, part], ignore_index=True)
        new, ends = _runs(rest, ["choice", "key"]) if len(rest) else (np.empty(0, int), np.empty(0, int))
        long = ends - new > longest
        for s, e in zip(new[long], ends[long]):
            yield rest.iloc[s:e], True
        if len(new):
            last = rest.iloc[new[-1] :]
            running = last[["choice", "key"]].iloc[0] if long[-1] else None
            ready = np.repeat(~long, ends - new)
            ready[new[-1] :] = False
            if ready.any():
                yield rest[ready], False
            rest = None if long[-1] else last.reset_index(drop=True)
    if rest is not None and len(rest):
        yield rest, False


def fingerprint_links(nodes: DataFrame, bits: int = 2) -> DataFrame:
    """(a, b) links over nodes(node bigint, print bigint) with distinct prints: exact for Hamming distance up to `bits`, as stars."""
    if not 0 <= bits <= 3:
        raise ValueError("fingerprints of four blocks meet at up to three differing bits")
    masks = _position_masks(bits)

    def meet(parts):
        for lists, long in _bounded_lists(parts, LONGEST_LIST):
            if long:
                yield pd.DataFrame({"a": lists["node"].to_numpy(), "b": lists["print"].to_numpy(), "long": True})
            else:
                yield _stars(lists, lambda own, _: _pairwise(own, bits)).assign(long=False)

    def probe(parts):
        for lists in _grouped(parts, ["choice", "key"]):
            yield _stars(lists, lambda own, choice: _pairwise(own, bits) if len(own) <= PAIRWISE else _probed(own, masks[choice], bits))

    met = written(_posted(nodes, _block_masks(bits)).mapInPandas(tidied(meet), "a bigint, b bigint, long boolean"), "print-links")
    links, long = met.where("NOT long").select("a", "b"), met.where("long").select(F.col("a").alias("node"), F.col("b").alias("print")).distinct()
    return links if long.isEmpty() else links.unionByName(_posted(long, masks).mapInPandas(tidied(probe), "a bigint, b bigint"))


def tally_counts(nodes: DataFrame, bits: int = 2) -> DataFrame:
    """One row: pairs that meet in posting lists (once a list), that the tally keeps, and that verification keeps."""

    def count(parts):
        met = kept = linked = 0
        for lists in _grouped(parts, ["choice", "key"]):
            new, ends = _runs(lists, ["choice", "key"])
            prints = lists["print"].values.astype(np.int64).view(np.uint64)
            for s, e in zip(new[ends - new > 1], ends[ends - new > 1]):
                for k in range(s, e - 1):
                    x = prints[k + 1 : e] ^ prints[k]
                    met, kept, linked = met + len(x), kept + int(_tallied(x, bits).sum()), linked + int((np.bitwise_count(x) <= bits).sum())
        yield pd.DataFrame({"met": [met], "tallied": [kept], "linked": [linked]})

    found = _posted(nodes, _block_masks(bits)).mapInPandas(tidied(count), "met bigint, tallied bigint, linked bigint")
    return found.agg(*(F.coalesce(F.sum(c), F.lit(0).cast("bigint")).alias(c) for c in ("met", "tallied", "linked")))


def simhash_groups(docs: DataFrame, shingle: int = 5, bits: int = 2) -> DataFrame:
    """doc_id, print, component_id (smallest doc_id reachable over links of at most `bits` differing bits)."""
    prints = written(docs.select(F.col("doc_id").cast("long").alias("doc_id"), fingerprint(text_or_empty(), shingle).alias("print")), "prints")
    nodes = written(prints.groupBy("print").agg(F.min("doc_id").alias("node")), "print-nodes")
    found = written(components(fingerprint_links(nodes.where("node IS NOT NULL"), bits)), "print-components")
    named = written(nodes.join(found, "node", "left").select("print", F.coalesce("component", "node").alias("component_id")), "print-names")
    return prints.join(named, "print").select("doc_id", "print", "component_id")


def digest_columns(groups: DataFrame) -> DataFrame:
    return groups.select("doc_id", F.lower(F.lpad(F.hex("print"), 16, "0")).alias("fingerprint"), "component_id")


# --- Near-duplicates by word shingles: fingerprint links verified on the shingles, and by prefixes of rare shingles whatever they miss ---


#: Parity bits of a shingle set of up to so many shingles; of larger ones twice as many for each doubling. They bound a pair's difference from below.
PARITY_BITS, PARITY_SHINGLES = 2048, 1024
#: Posting lists up to this length give all their pairs at once; entries of a longer one meet in blocks, block by block.
SHORT_LIST, SPAN_BLOCK, LIST_BLOCK = 64, 512, 4096
#: Long lists of each entry that a first spanning forest is sought in.
SPAN_LISTS = 2
#: Documents whose shingles are counted to order shingles by rarity, and shingles remembered. The order changes cost only.
ORDER_DOCS, ORDER_TERMS = 4_000, 100_000
#: Differing bits up to which fingerprints of the same shingles make a pair that is verified first.
PRINT_BITS = 2
#: Bits of the filter that tells which documents are hashed again.
WANTED_BITS = 1 << 24


class Nearness:
    """Integer tests for a Jaccard similarity of p / q or more, and the order of shingles: rare ones first, then by hash."""

    def __init__(self, similarity: float, common: np.ndarray, counts: np.ndarray) -> None:
        from fractions import Fraction

        share = Fraction(similarity).limit_denominator(1000)
        self.p, self.q, self.common, self.counts = share.numerator, share.denominator, common, counts

    def prefix(self, grams: np.ndarray) -> np.ndarray:
        """Of two sets that are near, one's prefix meets the other's: a near set shares p / q of this one's shingles at least."""
        n = len(grams)
        if not n:
            return grams
        seen = np.zeros(n, np.int64)
        if len(self.common):
            at = np.minimum(np.searchsorted(self.common, grams), len(self.common) - 1)
            seen = np.where(self.common[at] == grams, self.counts[at], 0)
        return grams[np.lexsort((grams, seen))[: n - -(-self.p * n // self.q) + 1]]

    def like_sizes(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return np.minimum(a, b) * self.q >= np.maximum(a, b) * self.p

    def can_meet(self, na: np.ndarray, at_a: np.ndarray, nb: np.ndarray, at_b: np.ndarray) -> np.ndarray:
        """Whether sets can be near whose first common shingle stands at these places of their orders: no more than what follows is shared."""
        return self.like_sizes(na, nb) & (np.minimum(na - at_a, nb - at_b) * (self.p + self.q) >= (na + nb) * self.p)

    def within(self, apart: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Whether a symmetric difference of `apart` shingles, of so many in both sets together, is near."""
        return apart * (self.q + self.p) <= sizes * (self.q - self.p)


def gram_set(text: str, shingle: int) -> np.ndarray:
    return np.unique(shingle_hashes(word_lists(text), shingle))


def set_digest(grams: np.ndarray) -> int:
    import xxhash

    return int(np.uint64(xxhash.xxh3_64_intdigest(grams.tobytes())).view(np.int64))


def parities(grams: np.ndarray) -> bytes:
    """Parity of how many shingles fall in each bin: where two sets' bits differ, at least one shingle is in one set only."""
    size = PARITY_BITS
    while size * PARITY_SHINGLES < len(grams) * PARITY_BITS:
        size *= 2
    return np.packbits((np.bincount((grams & np.uint64(size - 1)).astype(np.int64), minlength=size) & 1).astype(np.uint8)).tobytes()


def folded(bits: np.ndarray, words: int) -> np.ndarray:
    """Rows of parity bits as of fewer bins: the halves' parities add up."""
    while bits.shape[1] > words:
        half = bits.shape[1] // 2
        bits = bits[:, :half] ^ bits[:, half:]
    return bits


def _column(values: list) -> pd.Series:
    """A column of arrays or bytes, also of none: Arrow can't tell an empty column's kind otherwise."""
    return pd.Series(values, dtype=object)


def _bits_of(column: pd.Series, words: int = PARITY_BITS // 64) -> np.ndarray:
    """Parity bits of equally long entries, folded to so many 64-bit words."""
    return folded(np.frombuffer(b"".join(map(bytes, column)), np.uint64).reshape(len(column), -1), words)


def _common_shingles(docs: DataFrame, shingle: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that repeat in a sample of documents, ascending, and their counts."""
    every = max(1, docs.count() // ORDER_DOCS)

    def count(parts):
        for part in parts:
            if len(part):
                found, held = np.unique(np.concatenate([gram_set(t, shingle) for t in part["text"]]), return_counts=True)
                yield pd.DataFrame({"gram": found.view(np.int64), "held": held})

    sample = docs.where(F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(every)) == 0).select(text_or_empty().alias("text"))
    held = sample.mapInPandas(tidied(count), "gram bigint, held bigint").groupBy("gram").agg(F.sum("held").alias("held")).where("held > 1")
    top = held.orderBy(F.desc("held"), "gram").limit(ORDER_TERMS).toPandas()
    grams = top["gram"].to_numpy(np.int64).view(np.uint64)
    order = np.argsort(grams)
    return grams[order], top["held"].to_numpy(np.int64)[order]


def _grouped(parts, names: list[str]):
    """Runs of rows equal in `names`, over the ends of Arrow batches; rows come in their order. Yields frames of whole runs."""
    rest = None
    for part in parts:
        rest = part if rest is None else pd.concat([rest, part], ignore_index=True)
        if not len(rest):
            continue
        cut = int((rest[names] == rest[names].iloc[-1]).all(axis=1).to_numpy().argmax())
        if cut:
            yield rest.iloc[:cut]
            rest = rest.iloc[cut:].reset_index(drop=True)
    if rest is not None and len(rest):
        yield rest


def _runs(frame: pd.DataFrame, names: list[str]):
    keys = frame[names].to_numpy(np.int64)
    new = np.flatnonzero(np.r_[True, (keys[1:] != keys[:-1]).any(1)])
    return new, np.r_[new[1:], len(keys)]


def _met(sets: DataFrame, near: Nearness) -> DataFrame:
    """From sets(node, n, prefix): long = false: pairs (a, b) that meet in a short list where their first common shingle may be;
    long = true: entries (a = node) of the long list b, of so many."""
    made = "a bigint, b bigint, long boolean, n int, many int"

    def meet(parts):
        for lists in _grouped(parts, ["gram"]):
            new, ends = _runs(lists, ["gram"])
            node, n, at, gram = (lists[c].to_numpy(np.int64) for c in ("node", "n", "place", "gram"))
            two = new[ends - new == 2]
            pairs = [np.c_[node[two], node[two + 1]][near.can_meet(n[two], at[two], n[two + 1], at[two + 1])]]
            for s, e in zip(new[ends - new > 2], ends[ends - new > 2]):
                own, first = np.unique(node[s:e], return_index=True)
                size, place = n[s:e][first], at[s:e][first]
                if len(own) <= SHORT_LIST:
                    i, j = np.triu_indices(len(own), 1)
                    ok = near.can_meet(size[i], place[i], size[j], place[j])
                    pairs.append(np.c_[own[i[ok]], own[j[ok]]])
                else:
                    yield pd.DataFrame({"a": own, "b": gram[s], "long": True, "n": size, "many": len(own)})
            found = np.concatenate(pairs)
            found = np.unique(np.sort(found[found[:, 0] != found[:, 1]], axis=1), axis=0)
            yield pd.DataFrame({"a": found[:, 0], "b": found[:, 1], "long": False, "n": 0, "many": 0})

    postings = sets.select(F.posexplode("prefix").alias("place", "gram"), "node", "n")
    return postings.repartition("gram").sortWithinPartitions("gram").mapInPandas(tidied(meet), made)


def _forest(apart: np.ndarray, able: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges of a least spanning forest over the able pairs."""
    n, far = len(apart), np.iinfo(np.int32).max
    cost = np.where(able, apart, far).astype(np.int32)
    best, source, open_ = np.full(n, far, np.int32), np.zeros(n, np.int64), np.ones(n, bool)
    a, b = [], []
    for _ in range(n):
        x = int(np.where(open_, best, far).argmin())
        if not open_[x] or best[x] == far:
            x = int(open_.argmax())
        else:
            a.append(x)
            b.append(source[x])
        open_[x] = False
        less = cost[x] < best
        best[less], source[less] = cost[x][less], x
    return np.array(a, np.int64), np.array(b, np.int64)


def _apart(one: np.ndarray, two: np.ndarray) -> np.ndarray:
    """Differing bits of every row of one with every row of two."""
    return np.concatenate([np.bitwise_count(one[k : k + 16, None] ^ two[None]).sum(2, dtype=np.int32) for k in range(0, len(one), 16)]) if len(one) else np.empty((0, len(two)), np.int32)


def _spanning_pairs(entries: DataFrame, near: Nearness) -> DataFrame:
    """Likely pairs (a, b) from entries(list, node, n, parity, many) of long lists: of each block of a list a least spanning forest. An
    entry takes part in few of its lists, the same ones as others of its group, and blocks are dealt anew in each."""
    nth = F.row_number().over(Window.partitionBy("node").orderBy(F.xxhash64("list"), "list"))
    own = entries.select("node", "list", "many").withColumn("nth", nth).where(F.col("nth") <= SPAN_LISTS).drop("nth")
    block = F.pmod(F.xxhash64("node", "list"), F.ceil(F.col("many") / F.lit(SPAN_BLOCK)))
    own = own.withColumn("block", block).join(entries.select("node", "list", "n", "parity"), ["node", "list"])

    def meet(parts):
        for lists in _grouped(parts, ["list", "block"]):
            for s, e in zip(*_runs(lists, ["list", "block"])):
                part = lists.iloc[s:e].sort_values("node")
                node, n, bits = part["node"].to_numpy(np.int64), part["n"].to_numpy(np.int64), _bits_of(part["parity"])
                apart = _apart(bits, bits)
                a, b = _forest(apart, near.within(apart, n[:, None] + n) & near.like_sizes(n[:, None], n))
                yield pd.DataFrame({"a": np.minimum(node[a], node[b]), "b": np.maximum(node[a], node[b])})

    dealt = own.select("list", "block", "node", "n", "parity").repartition("list", "block").sortWithinPartitions("list", "block")
    return dealt.mapInPandas(tidied(meet), "a bigint, b bigint").distinct()


def _rest_of_long(entries: DataFrame, near: Nearness) -> DataFrame:
    """Pairs (a, b) of long lists, from entries(list, node, n, parity, many, component), of different components whose parities don't rule
    them out. Every two blocks of a list meet in a task of their own."""

    def meet(parts):
        for lists in _grouped(parts, ["list", "low", "high"]):
            for s, e in zip(*_runs(lists, ["list", "low", "high"])):
                own = lists.iloc[s:e].sort_values(["n", "node"])
                node, n, part, home, bits = *(own[c].to_numpy(np.int64) for c in ("node", "n", "component", "block")), _bits_of(own["parity"])
                low, high = np.flatnonzero(home == own["low"].iloc[0]), np.flatnonzero(home == own["high"].iloc[0])
                for at in range(0, len(low), 256):
                    mine = low[at : at + 256]
                    # Rows come by size, so that only a range of them can be near.
                    fit = high[np.searchsorted(n[high] * near.q, n[mine[0]] * near.p) : np.searchsorted(n[high] * near.p, n[mine[-1]] * near.q, side="right")]
                    able = near.within(_apart(bits[mine], bits[fit]), n[mine][:, None] + n[fit]) & near.like_sizes(n[mine][:, None], n[fit]) & (part[mine][:, None] != part[fit])
                    a, b = (x[y] for x, y in zip((mine, fit), np.nonzero(able)))
                    yield pd.DataFrame({"a": np.minimum(node[a], node[b]), "b": np.maximum(node[a], node[b])})

    several = entries.groupBy("list").agg(F.min("component").alias("one"), F.max("component").alias("two")).where("one <> two").select("list")
    blocks = F.ceil(F.col("many") / F.lit(LIST_BLOCK))
    dealt = entries.join(several, "list", "left_semi").withColumn("block", F.pmod(F.xxhash64("node", F.lit(3)), blocks))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0).cast("bigint"), blocks - 1))).withColumn("low", F.least("block", "other")).withColumn("high", F.greatest("block", "other"))
    keys = ["list", "low", "high"]
    return dealt.drop("other", "many").repartition(*keys).sortWithinPartitions(*keys).mapInPandas(tidied(meet), "a bigint, b bigint").distinct()


def _not_ruled_out(pairs: DataFrame, marks: DataFrame, near: Nearness) -> DataFrame:
    """Pairs (a, b) whose parities leave a near difference possible, and how many bits differ."""

    def test(parts):
        for part in parts:
            if not len(part):
                continue
            size = np.c_[part["pa"].map(len), part["pb"].map(len)].min(1)
            sizes, apart = part["na"].to_numpy(np.int64) + part["nb"].to_numpy(np.int64), np.zeros(len(part), np.int64)
            lengths = part["pa"].map(len).to_numpy() * (1 << 32) + part["pb"].map(len).to_numpy()
            for length in np.unique(lengths):
                at = np.flatnonzero(lengths == length)
                words = int(size[at[0]]) // 8
                apart[at] = np.bitwise_count(_bits_of(part["pa"].iloc[at], words) ^ _bits_of(part["pb"].iloc[at], words)).sum(1, dtype=np.int64)
            ok = near.within(apart, sizes)
            yield part.loc[ok, ["a", "b"]].assign(apart=apart[ok])

    one = marks.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("parity").alias("pa"))
    two = marks.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("parity").alias("pb"))
    return pairs.join(one, "a").join(two, "b").select("a", "b", "na", "nb", "pa", "pb").mapInPandas(tidied(test), "a bigint, b bigint, apart bigint")


def _likely(pairs: DataFrame) -> DataFrame:
    """Of the pairs (a, b, apart) each node's with its smallest partner and with its nearest: most groups hang together by these."""
    both = pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"), "apart"))
    best = both.groupBy("a").agg(F.min("b").alias("least"), F.min(F.struct("apart", "b"))["b"].alias("nearest"))
    chosen = best.select("a", F.explode(F.array("least", "nearest")).alias("b"))
    return chosen.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def print_pairs(prints: DataFrame, bits: int = PRINT_BITS) -> DataFrame:
    """Pairs (a, b) of the nodes of prints(node, print) by the index of positional bytes, its tally and the test of the bits: each other
    node of a fingerprint with its first one, and the first ones of fingerprints as they are linked."""
    prints = prints.distinct()
    first = written(prints.groupBy("print").agg(F.min("node").alias("node")), "print-nodes")
    same = prints.join(first.withColumnRenamed("node", "first"), "print").select(F.col("first").alias("a"), F.col("node").alias("b"))
    both = same.unionByName(fingerprint_links(first, bits)).where("a <> b")
    return both.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def _across(pairs: DataFrame, found: DataFrame) -> DataFrame:
    """The pairs (a, b) whose nodes the components found(node, component) leave apart."""
    one, two = found.select(F.col("node").alias("a"), F.col("component").alias("ca")), found.select(F.col("node").alias("b"), F.col("component").alias("cb"))
    return pairs.join(one, "a", "left").join(two, "b", "left").where(F.coalesce("ca", "a") != F.coalesce("cb", "b")).select("a", "b")


def _verified(pairs: DataFrame, docs: DataFrame, marks: DataFrame, near: Nearness, shingle: int) -> DataFrame:
    """The pairs (a, b) that are near by their shingle sets. Documents that no pair needs are not hashed again, but for
    the false hits of a bit filter, which the join drops."""
    nodes = pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node"))).distinct()
    place = F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(WANTED_BITS))
    wanted = nodes.join(marks.select("node", "doc_id"), "node").select(place.alias("place"))

    def flag(parts):
        own = np.zeros(WANTED_BITS, np.uint8)
        for part in parts:
            own[part["place"].to_numpy(np.int64)] = 1
        yield pd.DataFrame({"own": [np.packbits(own).tobytes()]})

    filled = np.zeros(WANTED_BITS // 8, np.uint8)
    for row in wanted.coalesce(4).mapInPandas(tidied(flag), "own binary").toLocalIterator():
        filled |= np.frombuffer(bytes(row["own"]), np.uint8)
    shared = docs.sparkSession.sparkContext.broadcast(filled)

    def hashed(parts):
        for part in parts:
            at = part["place"].to_numpy(np.int64)
            part = part[(shared.value[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).astype(bool)]
            sets = [gram_set(t, shingle) for t in part["text"]]
            yield pd.DataFrame({"node": np.array([set_digest(g) for g in sets], np.int64), "doc_id": part["doc_id"].to_numpy(np.int64), "grams": _column([g.view(np.int64) for g in sets])})

    again = docs.select("doc_id", text_or_empty().alias("text"), place.alias("place")).mapInPandas(tidied(hashed), "node bigint, doc_id bigint, grams array<bigint>")
    grams = written(again, "near-grams").join(marks.select("node", "doc_id"), ["node", "doc_id"], "left_semi").select("node", "grams")
    one, two = grams.select(F.col("node").alias("a"), F.col("grams").alias("ga")), grams.select(F.col("node").alias("b"), F.col("grams").alias("gb"))
    both = F.size(F.array_intersect("ga", "gb"))
    enough = both * (near.p + near.q) >= (F.size("ga") + F.size("gb")) * near.p
    return written(pairs.join(one, "a").join(two, "b").where(enough).select("a", "b"), "near-links")


def near_links(docs: DataFrame, marks: DataFrame, sets: DataFrame, near: Nearness, shingle: int) -> DataFrame:
    """(a, b) links over the nodes of marks(node, doc_id, n, parity), all of them near, which join whatever near pairs join.
    sets(node, n, prefix, print) has a row for each document.

    What the fingerprints link is verified first, and with it likely pairs of the prefixes: their links join most groups, and of all
    other candidates only those between two components are looked at, so that few pairs of sets are sent to one place."""
    linked = print_pairs(sets.select("node", "print"))
    met = written(_met(sets, near), "near-met")
    pairs = written(_not_ruled_out(met.where("NOT long").select("a", "b").distinct(), marks, near), "near-candidates")
    long = met.where("long").select(F.col("b").alias("list"), F.col("a").alias("node"), "many")
    some = not long.isEmpty()
    if some:
        brief = marks.select("node", "n", fold_parity("parity").alias("parity"))
        long = written(long.join(brief, "node"), "near-long")
        linked = linked.unionByName(_spanning_pairs(long, near))
    first = _likely(pairs).unionByName(_not_ruled_out(linked, marks, near).select("a", "b")).distinct()
    links = _verified(written(first, "near-pairs"), docs, marks, near, shingle)
    found = written(components(links), "near-components")
    rest = _across(pairs, found)
    if some:
        named = long.join(found, "node", "left").withColumn("component", F.coalesce("component", "node"))
        rest = rest.unionByName(_not_ruled_out(_rest_of_long(named, near), marks, near).select("a", "b")).distinct()
    rest = written(rest, "near-pairs")
    return links if rest.isEmpty() else links.unionByName(_verified(rest, docs, marks, near, shingle))


def fold_parity(column: str) -> Column:
    @F.pandas_udf("binary")
    def fold(parity: pd.Series) -> pd.Series:
        return parity.map(lambda x: folded(np.frombuffer(x, np.uint64)[None], PARITY_BITS // 64).tobytes())

    return F.when(F.octet_length(column) > PARITY_BITS // 8, fold(column)).otherwise(F.col(column))


def _shingle_sets(docs: DataFrame, shingle: int, near: Nearness) -> DataFrame:
    """doc_id, node (a digest of the shingle set), n, prefix, parity, print (the fingerprint of the shingles, repeats included)."""

    def made(text: str) -> tuple:
        hashes = shingle_hashes(word_lists(text), shingle)
        grams = np.unique(hashes)
        return set_digest(grams), len(grams), near.prefix(grams).view(np.int64), parities(grams), majority_bits(hashes)

    def run(parts):
        for part in parts:
            node, n, prefix, parity, prints = zip(*map(made, part["text"])) if len(part) else ((),) * 5
            yield pd.DataFrame(
                {
                    "doc_id": part["doc_id"].to_numpy(np.int64), "node": np.array(node, np.int64), "n": np.array(n, np.int32),
                    "prefix": _column(list(prefix)), "parity": _column(list(parity)), "print": np.array(prints, np.int64),
                }
            )

    return docs.select("doc_id", text_or_empty().alias("text")).mapInPandas(tidied(run), "doc_id bigint, node bigint, n int, prefix array<bigint>, parity binary, print bigint")


def _near_groups(docs: DataFrame, shingle: int, similarity: float) -> DataFrame:
    """doc_id, node, component_id, and the node whose row of that id represents the component."""
    docs = docs.where(F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    near = Nearness(similarity, *_common_shingles(docs, shingle))
    sets = written(_shingle_sets(docs, shingle, near), "near-sets")
    marks = sets.groupBy("node").agg(F.min(F.struct("doc_id", "n", "parity")).alias("m")).select("node", "m.*")
    marks = written(marks, "near-marks")
    found = written(components(near_links(docs, marks, sets.select("node", "n", "prefix", "print"), near, shingle)), "near-components")
    named = written(marks.select("node", "doc_id").join(found, "node", "left").select("node", "doc_id", F.coalesce("component", "node").alias("component")), "near-named")
    first = F.min(F.struct("doc_id", "node"))
    least = written(named.groupBy("component").agg(first["doc_id"].alias("component_id"), first["node"].alias("first_node")), "near-least")
    named = written(named.join(least, "component").select("node", "component_id", "first_node"), "near-names")
    return sets.select("doc_id", "node").join(named, "node")


def near_duplicates(docs: DataFrame, shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """doc_id, component_id: groups of documents linked by shingle sets of that Jaccard similarity or more."""
    return _near_groups(docs, shingle, similarity).select("doc_id", "component_id")


def keep_representatives(docs: DataFrame, shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """docs without the members of a group but its smallest id; rows without an id stay. An id may have several texts: each is judged by
    itself, and of texts of the smallest id in one group, and of rows equal in id and shingles, one stays."""
    groups = _near_groups(docs, shingle, similarity).withColumn("stays", (F.col("doc_id") == F.col("component_id")) & (F.col("node") == F.col("first_node")))
    groups = written(groups.select("doc_id", "node", "stays"), "near-groups")
    many = written(groups.groupBy("doc_id").count().where("count > 1").select("doc_id"), "near-repeats")
    out = groups.where("NOT stays").select("doc_id").unionByName(many).distinct()
    single = docs.join(out.hint("shuffle_hash"), "doc_id", "left_anti").select(*docs.columns)
    if many.isEmpty():
        return single

    @F.pandas_udf("bigint")
    def node_of(texts: pd.Series) -> pd.Series:
        return pd.Series([set_digest(gram_set(t, shingle)) for t in texts], dtype="int64")

    again = docs.join(many.hint("shuffle_hash"), "doc_id", "left_semi").select(F.struct(*docs.columns).alias("row"), F.col("doc_id").cast("long").alias("own id"), node_of(text_or_empty()).alias("own node"))
    stays = groups.where("stays").select(F.col("doc_id").alias("own id"), F.col("node").alias("own node")).distinct()
    again = again.join(stays, ["own id", "own node"], "left_semi").dropDuplicates(["own id", "own node"])
    return single.unionByName(again.select("row.*"))
