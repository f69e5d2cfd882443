"""Mixing sources to target weights by soft domain membership.

A classifier fitted on a bounded labelled table (naive Bayes over byte pairs with a fitted temperature) gives each document
a posterior over domains. Nonnegative rates, one per document, are the nearest to one (in squares, weighted by tokens) with which
the expected domain totals, the sums of rate x tokens x posterior, equal the targets. They have one price per domain: a rate is one
less the posterior's product with the prices, or zero. The prices are found by Newton steps, so a pass over the documents needs
only them and gives one partial sum per pair of domains and task.

Defined results: null and empty texts have no tokens, the prior as posterior and a rate like others; documents with a
null domain teach nothing; without labelled rows there is the one domain `all`; repeated rows share one rate; texts of any
length are learned from and scored whole; an empty table gives no rows; extra columns are ignored, or kept by `mix`.
"""

from __future__ import annotations

import warnings

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from dcmine.llm.common import keys_of, shared, texts_of, tidied, with_text, written

#: Labelled rows learned from; more domains than can be broadcast (a quarter of a megabyte each) are an error.
SAMPLE_ROWS, DOMAINS = 4_000, 256
#: Temperatures tried.
HEATS = (1, 2, 5, 10, 20, 40)


class Classifier:
    """Naive Bayes over byte pairs: domains in ascending order, their numbers of rows, and counts of byte pairs in their texts."""

    def __init__(self, domains: list[str], rows: np.ndarray, counts: np.ndarray) -> None:
        self.domains = domains or ["all"]
        held = (rows if domains else np.zeros(1)) + 1.0
        self.prior = np.log(held / held.sum())
        self.heat = 1.0
        counts = (counts if domains else np.zeros((1, 1 << 16))) + 0.5
        self.table = np.ascontiguousarray(np.log(counts / counts.sum(1, keepdims=True)).astype(np.float32).T)

    def _mean(self, raw: bytes) -> np.ndarray:
        """Mean log likelihood of a text's byte pairs in each domain."""
        out, n = np.zeros(len(self.domains)), len(raw) - 1
        for at in range(0, max(0, n), 1 << 18):
            out += self.table[_pairs(raw[at : at + (1 << 18) + 1])].sum(0, dtype=np.float64)
        return out / max(1, n)

    def _posterior(self, means: np.ndarray, heat: float) -> np.ndarray:
        x = self.prior + heat * means
        x = np.exp(x - x.max(1, keepdims=True))
        return x / x.sum(1, keepdims=True)

    def membership(self, texts) -> tuple[np.ndarray, np.ndarray]:
        """Tokens (words between blanks) and posteriors of an Arrow column of texts."""
        tokens, means = np.zeros(len(texts), np.int64), np.zeros((len(texts), len(self.domains)))
        for k, t in enumerate(texts):
            raw = t.as_py().encode("utf-8", "surrogatepass")
            tokens[k], means[k] = len(raw.split()), self._mean(raw)
        return tokens, self._posterior(means, self.heat)


def _pairs(raw: bytes) -> np.ndarray:
    b = np.frombuffer(raw, np.uint8).astype(np.uint16)
    return (b[:-1] << 8) | b[1:]


def _pair_counts(rows: DataFrame, domains: list[str]) -> np.ndarray:
    """Of rows(domain, half, text): counts by half, domain and byte pair, summed up within a task first."""
    nth = {d: k for k, d in enumerate(domains)}

    def run(parts):
        held: dict[int, np.ndarray] = {}
        for part in parts:
            for domain, half, text in zip(part["domain"], part["half"], part["text"]):
                raw = text.encode("utf-8", "surrogatepass")
                own = held.setdefault(int(half) * len(nth) + nth[domain], np.zeros(1 << 16, np.int64))
                for at in range(0, len(raw) - 1, 1 << 20):
                    own += np.bincount(_pairs(raw[at : at + (1 << 20) + 1]), minlength=1 << 16)
        for k, own in held.items():
            some = np.flatnonzero(own)
            yield pd.DataFrame({"k": k, "pair": some, "n": own[some]})

    got = rows.mapInPandas(tidied(run), "k int, pair int, n bigint").groupBy("k", "pair").agg(F.sum("n").alias("n")).toPandas()
    out = np.zeros((2 * len(domains), 1 << 16))
    out[got["k"].to_numpy(int), got["pair"].to_numpy(int)] = got["n"].to_numpy(float)
    return out.reshape(2, len(domains), 1 << 16)


def learn(labelled: DataFrame, only: DataFrame | None = None, sample_rows: int = SAMPLE_ROWS) -> Classifier:
    """From labelled(doc_id, text, domain), or its rows with an id of `only`: the sample_rows ids of least hash, their texts whole.
    Ids are chosen before texts are read, so that no text is shuffled or collected. The temperature is the one under which a table
    of half of the rows gives the other half's domains the least loss."""
    spark = labelled.sparkSession
    able = labelled.where(F.col("domain").isNotNull() & F.col("text").isNotNull())
    ids = able.select("doc_id") if only is None else only.select("doc_id").join(able.select("doc_id"), "doc_id", "left_semi")
    chosen = written(ids.where("doc_id IS NOT NULL").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows), "mixing-sample")
    half = F.pmod(F.xxhash64("doc_id", F.lit(17)), F.lit(2)).cast("int").alias("half")
    rows = able.join(F.broadcast(chosen), "doc_id", "left_semi").select(half, F.col("domain").cast("string").alias("domain"), "text")
    held = {(r["half"], r["domain"]): r["n"] for r in rows.groupBy("half", "domain").agg(F.count(F.lit(1)).alias("n")).orderBy("domain").limit(2 * DOMAINS + 2).collect()}
    domains = sorted({d for _, d in held})
    if len(domains) > DOMAINS:
        raise ValueError(f"more than {DOMAINS} domains can't be mixed")
    if not domains:
        return Classifier([], np.zeros(0), np.zeros(0))
    counts = _pair_counts(rows, domains)
    sizes = np.array([[held.get((h, d), 0) for d in domains] for h in (0, 1)], float)
    made = Classifier(domains, sizes.sum(0), counts.sum(0))
    if len(domains) > 1 and sizes.sum(1).min() > 0:
        half_made = Classifier(domains, sizes[0], counts[0])
        load, nth = shared(spark, half_made), {d: k for k, d in enumerate(domains)}

        def losses(parts):
            total = np.zeros(len(HEATS))
            for part in parts:
                if len(part):
                    one = load()
                    means = np.array([one._mean(t.encode("utf-8", "surrogatepass")) for t in part["text"]])
                    own = part["domain"].map(nth).to_numpy(int)
                    total -= [np.log(one._posterior(means, h)[np.arange(len(own)), own] + 1e-12).sum() for h in HEATS]
            yield pd.DataFrame({"heat": range(len(HEATS)), "loss": total})

        got = rows.where("half = 1").mapInPandas(tidied(losses), "heat int, loss double").groupBy("heat").agg(F.round(F.sum("loss"), 6).alias("loss")).collect()
        made.heat = float(HEATS[min((r["loss"], r["heat"]) for r in got)[1]])
    return made


def memberships(docs: DataFrame, classifier: Classifier, keys: tuple[str, ...] = ("doc_id",), prices: np.ndarray | None = None) -> DataFrame:
    """keys, n_tokens, posterior array<double> in the order of the classifier's domains. With prices the rate in the posterior's place:
    a second Python function behind this one would take as many workers again, which stay with the executor and share its memory."""
    import pyarrow as pa

    load = shared(docs.sparkSession, classifier)
    ready, kinds = with_text(docs, keys)

    def run(batches):
        for batch in batches:
            tokens, posterior = load().membership(texts_of(batch))
            last = pa.array(list(posterior), pa.list_(pa.float64())) if prices is None else pa.array(rates_of(posterior, prices), pa.float64())
            columns, names = keys_of(batch)
            yield pa.RecordBatch.from_arrays([*columns, pa.array(tokens, pa.int64()), last], names=[*names, "n_tokens", made])

    made, kind = ("posterior", "array<double>") if prices is None else ("rate", "double")
    return ready.mapInArrow(tidied(run), f"{kinds}, n_tokens bigint, {made} {kind}")


def rates_of(posterior: np.ndarray, prices: np.ndarray) -> np.ndarray:
    return np.maximum(0, 1 - posterior @ prices)


def target_totals(totals: np.ndarray, targets: dict[str, float] | None, domains: list[str], temper: float, keep_all: bool) -> np.ndarray:
    """Wanted tokens per domain. Without targets: the natural shares to the power `temper`. keep_all: as many tokens in all
    as let every domain keep what it has."""
    share = totals / max(totals.sum(), 1e-12)
    wanted = np.array([targets.get(d, 0.0) for d in domains]) if targets else np.where(share > 0, np.maximum(share, 1e-12) ** temper, 0)
    wanted = wanted / max(wanted.sum(), 1e-12)
    scale = max([1.0, *(share[wanted > 0] / wanted[wanted > 0])]) if keep_all else 1.0
    return wanted * totals.sum() * scale


class Fit:
    def __init__(self, prices: np.ndarray, totals: np.ndarray, wanted: np.ndarray, unmet: dict[str, tuple[float, float]]) -> None:
        """unmet: total and target of each domain out of tolerance."""
        self.prices, self.totals, self.wanted, self.unmet = prices, totals, wanted, unmet


def fit_rates(members: DataFrame, domains: list[str], targets: dict[str, float] | None = None, temper: float = 0.7, keep_all: bool = False, tolerance: float = 1e-3, most_steps: int = 80) -> Fit:
    """Newton steps on the prices over members(n_tokens, posterior), one aggregation over the documents a step, until each domain's
    total is within `tolerance` of its own target; domains for which that can't be done are named in a warning and in Fit.unmet."""
    n = len(domains)

    def sums(prices: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
        """Totals, the products of the posteriors of documents with a rate over zero, and the documents' part of the dual value."""

        def run(parts):
            total = np.zeros(n + n * n + 1)
            for part in parts:
                if len(part):
                    p = np.array(part["posterior"].tolist()).reshape(len(part), n)
                    t = part["n_tokens"].to_numpy(float)
                    r = rates_of(p, prices)
                    total[:n] += (r * t) @ p
                    total[n:-1] += (p.T @ (p * (t * (r > 0))[:, None])).ravel()
                    total[-1] += t @ ((r - 1) ** 2 / 2 + (p @ prices) * r)
            yield pd.DataFrame({"k": np.arange(len(total)), "v": total})

        got = members.select("n_tokens", "posterior").mapInPandas(tidied(run), "k int, v double").groupBy("k").agg(F.sum("v").alias("v")).toPandas()
        out = np.zeros(n + n * n + 1)
        out[got["k"].to_numpy(int)] = got["v"].to_numpy(float)
        return out[:n], out[n:-1].reshape(n, n), float(out[-1])

    prices = np.zeros(n)
    now, gram, value = sums(prices)
    everything = max(now.sum(), 1.0)
    wanted = target_totals(now, targets, domains, temper, keep_all)
    scale = np.maximum(wanted, everything * 1e-9)
    held = np.diag(gram) > 0  # the others have no document at all, and no price that would help
    ridge = 1e-9 * np.diag(gram)[held]
    best, step, stuck = (n + 1, np.inf, prices, now), 1.0, 0
    for _ in range(most_steps):
        off = np.abs(now - wanted) / scale
        mark = (int((off > tolerance).sum()), float(off.sum()))
        stuck = 0 if mark[0] < best[0] or mark[1] < 0.99 * best[1] else stuck + 1
        best = min(best, (*mark, prices, now), key=lambda x: x[:2])
        if not mark[0] or stuck >= 12:
            break
        move, step = np.zeros(n), min(1.0, 4 * step)
        move[held] = np.linalg.solve(gram[np.ix_(held, held)] + np.diag(ridge), (now - wanted)[held])
        while True:
            new = prices + step * move
            new_now, new_gram, part = sums(new)
            new_value = part - float(new @ wanted)
            if new_value >= value - 1e-12 * everything or step < 1e-4:
                break
            step /= 4
        prices, now, gram, value = new, new_now, new_gram, new_value
    _, _, prices, now = best
    unmet = {d: (float(t), float(w)) for d, t, w, ok in zip(domains, now, wanted, np.abs(now - wanted) <= tolerance * scale) if not ok}
    if unmet:
        warnings.warn(f"tokens and targets of domains that were not met: {unmet}", stacklevel=2)
    return Fit(prices, now, wanted, unmet)


def with_rates(members: DataFrame, fit: Fit, domains: list[str], least_copies: int = 0, id_column: str = "doc_id") -> DataFrame:
    """members, rate and copies."""

    prices = fit.prices

    @F.pandas_udf("double")
    def rate(posterior: pd.Series) -> pd.Series:
        return pd.Series(rates_of(np.array(posterior.tolist()).reshape(len(posterior), len(domains)), prices))

    return with_copies(members.withColumn("rate", rate("posterior")), least_copies, id_column)


def with_copies(rated: DataFrame, least_copies: int = 0, id_column: str = "doc_id") -> DataFrame:
    """rated and copies: the rate rounded up or down by a draw from the id's hash, so that its mean is the rate."""
    draw = F.pmod(F.xxhash64(F.col(id_column), F.lit(977)), F.lit(1 << 20)) / float(1 << 20)
    return rated.withColumn("copies", F.greatest(F.lit(least_copies), F.floor(F.col("rate") + draw).cast("int")))


def learn_languages(docs: DataFrame, labels: DataFrame) -> Classifier:
    """The labelled table of the queries: documents that `labels` lists, their language being the domain."""
    return learn(docs.select("doc_id", "text", F.col("lang").alias("domain")), only=labels)


def mixture(docs: DataFrame, classifier: Classifier, targets: dict[str, float] | None = None, temper: float = 0.7, keep_all: bool = False) -> DataFrame:
    """doc_id, n_tokens, domain (likeliest), posterior, rate, copies."""
    members = written(memberships(docs, classifier), "memberships")
    fit = fit_rates(members, classifier.domains, targets, temper, keep_all)
    rated = with_rates(members, fit, classifier.domains)
    names = F.array(*(F.lit(d) for d in classifier.domains))
    domain = F.element_at(names, F.array_position("posterior", F.array_max("posterior")).cast("int"))
    return rated.select("doc_id", "n_tokens", domain.alias("domain"), "posterior", "rate", "copies")


def mix(docs: DataFrame, classifier: Classifier, targets: dict[str, float] | None = None, temper: float = 0.7, keep_all: bool = True, least_copies: int = 1) -> DataFrame:
    """The documents' rows, each as often as its copies say; by default none is lost and scarce domains repeat."""
    members = written(memberships(docs, classifier), "memberships")
    fit = fit_rates(members, classifier.domains, targets, temper, keep_all)
    again = memberships(docs.select(F.struct(*docs.columns).alias("row")), classifier, ("row",), fit.prices)
    return with_copies(again, least_copies, "row.doc_id").withColumn("nth", F.explode(F.sequence(F.lit(1), F.col("copies")))).select("row.*")
