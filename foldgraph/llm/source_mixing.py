"""Operator 6: mixing to target weights by soft membership.

A classifier learned from the labels table gives each document the posteriors of its domains (plain, junk, toxic).  Then
nonnegative rates for all documents are fitted by projected gradient, so that the expected tokens of each
domain come to their targets while rates stay near 1: least squares, with a ridge.  A step needs only as many sums as
there are domains; a document's rate follows from the sums so far, so steps keep no state on the executors.

A smaller ridge comes closer to the targets and lets rates differ more; ``residuals`` tells how far the totals are from
them.  Posteriors are soft, so a domain's share can't fall to nothing: nearly every document holds a little of it.

Bound: ``SAMPLE`` labelled texts of each domain, the first by a hash of doc_id, without those of more than ``LONGEST``
characters; posteriors, tokens, sums and rates cover all rows and whole texts.

Nulls and odd rows: a null or empty text has no tokens, the domains' priors and the rate 1, as nothing pulls at it;
repeated rows are fitted each; labels with null or other values than 0 and 1 are ignored; a domain
with under ``LEAST`` labelled texts is left out, and with fewer than two domains all rates are 1.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, StructType

from .common import boxed, durable, lean, ship, table, unboxed
from .jaccard_join import LOWER, SPACE
from .suffix_dedup import Hasher, U, mix

DOMAINS = ("plain", "junk", "toxic")
#: Shares of tokens wanted.
TARGETS = {"plain": 0.95, "junk": 0.05, "toxic": 0.0}
SAMPLE, LONGEST, LEAST = 2000, 20_000, 5
#: Bytes of a word's beginning and of its end that are looked at.
HEAD, TAIL = 5, 3
BUCKETS, EPOCHS, RATE, VALUE = 1 << 18, 6, 0.3, 0.1
RIDGE, STEPS, TOLERANCE = 0.02, 60, 1e-5
#: The ridge of the query, whose rates may differ more.
CLOSE = 0.002
#: A document stays whole from this rate on.
WHOLE = 0.9


def word_buckets(texts: list[str]) -> Iterator[np.ndarray]:
    """The hashed beginning and end of each word of each text, two columns."""
    hasher, room = None, 0
    group: list[bytes] = []

    def flush() -> Iterator[np.ndarray]:
        nonlocal hasher, room
        data = LOWER[np.frombuffer(b" ".join([*group, b""]), np.uint8)]
        if len(data) > room:
            room = max(len(data), 1 << 19)
            hasher = Hasher(room)
        with np.errstate(over="ignore"):
            hasher.load(data)
            gap = SPACE[data]
            start = np.flatnonzero(~gap & np.r_[True, gap[:-1]])
            stop = np.flatnonzero(~gap & np.r_[gap[1:], True]) + 1
            head, tail = hasher.of(0, start, np.minimum(start + HEAD, stop)), hasher.of(1, np.maximum(stop - TAIL, start), stop)
            words = (np.stack([head, tail], axis=1) % U(BUCKETS)).astype(np.int64)
        first = 0
        for last in np.searchsorted(start, np.cumsum([len(t) + 1 for t in group])).tolist():
            yield words[first:last]
            first = last

    size = 0
    for t in texts:
        b = t.encode("utf-8", "surrogatepass")
        if group and size + len(b) > 1 << 18:
            yield from flush()
            group.clear()
            size = 0
        group.append(b)
        size += len(b) + 1
    if group:
        yield from flush()


class Classifier:
    """Multinomial logistic regression over the distinct hashed word ends of a text, by adaptive gradient steps.

    It is learned on three quarters of the sample, with the domains as the sample has them; the rest fits a scale for
    its evidence, and the priors are those of all labelled texts.
    """

    def __init__(self, texts: list[str], domains: list[int], priors: np.ndarray):
        k = len(priors)
        words = [np.unique(w) for w in word_buckets(texts)]
        train = [i for i in range(len(texts)) if i % 4]
        held = [i for i in range(len(texts)) if i % 4 == 0]
        shares = np.bincount(np.array(domains)[train], minlength=k) + 1.0
        self.weights, self.bias = np.zeros((BUCKETS, k), np.float32), np.zeros(k)
        seen = np.full((BUCKETS, k), 1e-2, np.float32)
        rng = np.random.default_rng(3)
        for epoch in range(EPOCHS):
            for i in rng.permutation(train):
                w = words[i]
                z = self.bias + self.weights[w].sum(axis=0) * VALUE
                p = np.exp(z - z.max())
                g = p / p.sum()
                g[domains[i]] -= 1
                seen[w] += (g * VALUE) ** 2
                self.weights[w] -= RATE * g * VALUE / np.sqrt(seen[w])
                self.bias -= 0.01 * g
        self.priors = np.log(np.maximum(priors, 1e-9)) - np.log(shares / shares.sum())
        y = np.array([domains[i] for i in held], int)
        raw = np.array([self._evidence(words[i]) for i in held]).reshape(len(held), k)
        balance = priors[y] / np.maximum(np.bincount(y, minlength=k) / max(1, len(y)), 1e-9)[y]
        best = (np.inf, 1.0)
        for scale in (0.1, 0.2, 0.3, 0.5, 0.7, 1.0, 1.5, 2.0, 3.0):
            p = self._posterior(raw, scale)
            best = min(best, (-float((balance * np.log(np.maximum(p[np.arange(len(y)), y], 1e-9))).sum()), scale))
        self.scale = best[1]

    def _evidence(self, words: np.ndarray) -> np.ndarray:
        return self.bias + self.weights[words].sum(axis=0, dtype=np.float64) * VALUE

    def _posterior(self, evidence: np.ndarray, scale: float) -> np.ndarray:
        z = self.priors + scale * evidence
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return z / z.sum(axis=1, keepdims=True)

    def posteriors(self, words: list[np.ndarray]) -> np.ndarray:
        return self._posterior(np.array([self._evidence(np.unique(w)) for w in words]).reshape(len(words), -1), self.scale)


def learn(docs: DataFrame, labels: DataFrame) -> tuple[list[str], Classifier] | None:
    """The domains that have labelled texts enough, and the classifier."""
    domain = F.when(F.col("toxic") == 1, 2).when(F.col("quality") == 0, 1).otherwise(0)
    told = labels.where(F.col("toxic").isin(0, 1) & F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull()).select("doc_id", domain.alias("domain")).groupBy("doc_id").agg(F.max("domain").alias("domain"))
    told = durable(told.join(docs.where(F.col("text").isNotNull()).select("doc_id").distinct(), "doc_id", "left_semi"))
    counts = {r["domain"]: r["count"] for r in told.groupBy("domain").count().collect()}
    used = sorted(d for d, n in counts.items() if n >= LEAST)
    if len(used) < 2:
        return None
    picked = None
    for d in used:
        some = told.where(F.col("domain") == d).orderBy(F.xxhash64("doc_id"), "doc_id").limit(SAMPLE)
        picked = some if picked is None else picked.unionByName(some)
    rows = docs.where(F.length("text") <= LONGEST).select("doc_id", "text").join(F.broadcast(picked), "doc_id")  # SAMPLE rows a domain at most
    found = sorted({r["doc_id"]: (r["text"], r["domain"]) for r in rows.collect()}.items(), key=lambda r: hash((r[0], 11)))
    sample = [(text, used.index(d)) for _, (text, d) in found]
    priors = np.array([counts[d] for d in used], float)
    return [DOMAINS[d] for d in used], Classifier([t for t, _ in sample], [d for _, d in sample], priors / priors.sum())


def _features(model: Classifier):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(at, 512) for b in batches for at in range(0, b.num_rows, 512)):
            words = list(word_buckets([t.as_py() or "" for t in batch.column("_text")]))
            rest = [c for c in batch.schema.names if c != "_text"]
            p = model.posteriors(words)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in rest), pa.array([len(w) for w in words], pa.int64()), pa.array(list(p), pa.list_(pa.float64()))], names=[*rest, "tokens", "posterior"])

    return run


def rate(relative: np.ndarray, posterior: np.ndarray, pulls: list[tuple[np.ndarray, float]], step: float, ridge: float = RIDGE) -> np.ndarray:
    """Rates after the steps so far: each has the domains' errors and the momentum with which it was taken."""
    now = point = np.ones(len(relative))
    for error, momentum in pulls:
        new = np.maximum(0.0, point - step * (relative * (posterior @ error) + ridge * (point - 1)))
        now, point = new, new + momentum * (new - now)
    return now if not pulls else new


def _state(relative, posterior, pulls, step, ridge):
    """The point at which the next step's errors are taken."""
    now = point = np.ones(len(relative))
    for error, momentum in pulls:
        new = np.maximum(0.0, point - step * (relative * (posterior @ error) + ridge * (point - 1)))
        now, point = new, new + momentum * (new - now)
    return point


def _sums(pulls, step, per_document: float, k: int, ridge: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(k)
        for batch in batches:
            tokens = batch.column("tokens").to_numpy().astype(float)
            p = batch.column("posterior").flatten().to_numpy().reshape(-1, k)
            total += (_state(tokens / per_document, p, pulls, step, ridge) * tokens) @ p
        yield pa.RecordBatch.from_arrays([pa.array([total.tolist()], pa.list_(pa.float64()))], names=["total"])

    return run


def fit_rates(features: DataFrame, domains: list[str], weights: dict[str, float], repeat: bool = True, ridge: float = RIDGE):
    """Steps (pulls, step, tokens a document) for stored ``features`` (tokens, posterior).

    Targets are the weights' shares of all tokens.  Without ``repeat`` the plain domain stays whole and the shares of the
    others, in a corpus that it fills to its own share, are upper bounds: a domain with less is left as it is.
    """
    k = len(domains)
    p = [F.sum(F.col("tokens") * F.col("posterior")[i]) for i in range(k)]
    first = features.agg(F.count(F.lit(1)).alias("n"), F.sum("tokens").alias("t"), F.sum(F.col("tokens").cast("double") ** 2).alias("q"), F.array(*p).alias("now")).first()
    if not first["n"] or not first["t"]:
        return [], 1.0, 1.0
    n, tokens, now = first["n"], float(first["t"]), np.array(first["now"])
    wanted = np.array([weights[d] for d in domains])
    wanted = wanted / wanted.sum() if wanted.sum() else np.full(k, 1 / k)
    target = wanted * tokens
    if not repeat:
        whole = domains.index("plain") if "plain" in domains else int(wanted.argmax())
        target = np.minimum(wanted * (now[whole] / wanted[whole]), now) if wanted[whole] > 0 else np.minimum(target, now)
    per_document = tokens / n
    step = 1.0 / (first["q"] / n / per_document**2 + ridge)
    pulls: list[tuple[np.ndarray, float]] = []
    t, last = 1.0, np.inf
    for _ in range(STEPS):
        if pulls:
            rows = features.mapInArrow(lean(_sums(pulls, step, per_document, k, ridge)), "total array<double>")
            now = np.array(rows.agg(F.array(*[F.sum(F.col("total")[i]) for i in range(k)]).alias("s")).first()["s"])
        error = (now - target) / tokens
        size = float(np.abs(error).max())
        if abs(size - last) < TOLERANCE and len(pulls) > 5:
            break
        if size > last:
            t = 1.0  # momentum starts anew where it overshoots
        last = size
        following = (1 + (1 + 4 * t * t) ** 0.5) / 2
        pulls.append((error, (t - 1) / following))
        t = following
    return pulls, step, per_document


def _rates(pulls, step, per_document, ridge):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p = batch.column("posterior").flatten().to_numpy().reshape(batch.num_rows, -1)
            r = rate(batch.column("tokens").to_numpy() / per_document, p, pulls, step, ridge)
            yield batch.append_column("rate", pa.array(r))

    return run


def mix_documents(docs: DataFrame, labels: DataFrame, keep: list[str], weights: dict[str, float] | None = None, repeat: bool = True, ridge: float = RIDGE) -> tuple[DataFrame, list[str]]:
    """The columns ``keep`` of ``docs`` with tokens, posteriors and fitted rate, and the domains' names."""
    ship(docs.sparkSession)
    learned = learn(docs, labels)
    if learned is None:
        plain = docs.select(boxed(keep), F.regexp_count(F.coalesce("text", F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")).cast("long").alias("tokens"))
        return unboxed(plain.withColumns({"posterior": F.array(F.lit(1.0)), "rate": F.lit(1.0)}), ["tokens", "posterior", "rate"]), ["plain"]
    domains, model = learned
    rows = docs.select(boxed(keep), F.col("text").alias("_text"))
    made = StructType([rows.schema["_kept"]]).add("tokens", "long").add("posterior", ArrayType(DoubleType()))
    features = durable(rows.mapInArrow(lean(_features(model)), made))
    steps = fit_rates(features.select("tokens", "posterior"), domains, weights or TARGETS, repeat, ridge)
    rated = features.mapInArrow(lean(_rates(*steps, ridge)), StructType(made.fields).add("rate", "double"))
    return unboxed(rated, ["tokens", "posterior", "rate"]), domains


def residuals(mixed: DataFrame, domains: list[str], weights: dict[str, float]) -> DataFrame:
    """(domain, target, before, after): expected tokens as shares of all tokens, wanted, as they are and as mixed."""
    whole = sum(weights[d] for d in domains)
    sums = [F.sum(F.col("tokens") * F.col("posterior")[i] * by).alias(f"s{k}{i}") for k, by in enumerate((F.lit(1.0), F.col("rate"))) for i in range(len(domains))]
    share = lambda k, i: F.coalesce(F.col(f"s{k}{i}") / F.col("t"), F.lit(0.0))
    rows = F.array(*[F.struct(F.lit(d).alias("domain"), F.lit(weights[d] / whole if whole else 0.0).alias("target"), share(0, i).alias("before"), share(1, i).alias("after")) for i, d in enumerate(domains)])
    return mixed.agg(F.sum("tokens").alias("t"), *sums).select(F.inline(rows))


def op6_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, domains = mix_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), ["doc_id"], ridge=CLOSE)
    return rows.select("doc_id", "tokens", *[F.col("posterior")[domains.index(d)].alias(f"p_{d}") if d in domains else F.lit(0.0).alias(f"p_{d}") for d in DOMAINS], "rate")
