"""Operator 7: toxicity by compression distance.

Two zstandard dictionaries are trained on a bounded sample of labelled texts, one on the toxic and one on the ordinary
texts, each from its own class alone.  Texts are trained on and compressed as streams of words: a lower-case word is a
code of 16 bytes, a digest, so that words match whole or not at all.  Each text is cut into windows of words, each
window is compressed with both dictionaries, and the bytes by which the toxic one makes it shorter are its distance.  A
logistic curve fitted on labelled texts that the dictionaries have not seen calibrates a text's distances into a score;
the same texts choose the size of the dictionaries among ``SIZES``.

Bound: ``SAMPLE`` labelled texts of each class, the first by a hash of doc_id, without those of more than ``LONGEST``
characters; everything else covers all rows and whole texts.

Nulls and odd rows: a null text is empty, has one empty window and the score of no evidence; repeated rows are scored
each; labels with a null id or null class are ignored; without labels of both classes every score is 0; a null
``doc_id`` counts as held out of training.
"""

from __future__ import annotations

import hashlib
import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .common import boxed, lean, ship, table, unboxed

#: Labelled texts of each class that are learned from at most, and characters of each at most.
SAMPLE, LONGEST = 6000, 20_000
#: Bytes of a word's code, and words in a window: a window stays under the 64 bytes from which zstandard codes literals
#: by entropy, so that lengths differ by matches alone.
CODE, WINDOW = 16, 2
#: Bytes of the toxic dictionary to choose from; the ordinary one is WIDER times as large, as ordinary texts have more words.
SIZES, WIDER = (24_576, 32_768, 49_152), 4
#: Bytes that a window must save with the toxic dictionary to be clear, by four measures; and must lose, by a fifth.
CLEAR, LOSS = (2, 6, 10, 18), -6
THRESHOLD = 0.7
#: Toxic share of the weighted calibration sample; above the labels' own share, as a missed toxic text costs more than
#: a refused clean one.
PRIOR = 0.4
#: All that parts words, ASCII other than letters and digits (fixed values), goes to a space; A to Z to lower case.
PLAIN = bytes(c | 32 if 65 <= c <= 90 else 32 if c < 128 and not chr(c).isalnum() else c for c in range(256))


class Codes(dict):
    """The code of each word met so far; forgotten when they are many."""

    def __missing__(self, word: bytes) -> bytes:
        if len(self) >= 1 << 19:
            self.clear()
        code = self[word] = hashlib.blake2b(word, digest_size=CODE).digest()
        return code


def stream(text: str, codes: Codes) -> bytes:
    """A text's words as codes."""
    return b"".join(map(codes.__getitem__, text.encode("utf-8", "surrogatepass").translate(PLAIN).split()))


def compressor(content: bytes):
    """Compression with a dictionary's content as history; its entropy tables are left out, as they blur single words."""
    import zstandard as zs

    places = max(14, (len(content) - 1).bit_length())
    params = zs.ZstdCompressionParameters(min_match=6, strategy=zs.STRATEGY_BTLAZY2, window_log=places + 1, chain_log=places + 1, hash_log=places - 1, search_log=4, target_length=16, write_checksum=0, write_content_size=0, write_dict_id=0, format=zs.FORMAT_ZSTD1_MAGICLESS)
    learned = zs.ZstdCompressionDict(content, dict_type=zs.DICT_TYPE_RAWCONTENT)
    learned.precompute_compress(compression_params=params)
    return zs.ZstdCompressor(dict_data=learned, compression_params=params).compress


def _apart(texts: list[bytes]) -> list[bytes]:
    """Texts without near copies of earlier ones: those that share two of their three least hashes of word triples."""
    seen: set[int] = set()
    out = []
    for t in texts:
        w = np.frombuffer(t, "<u8")[:: CODE // 8]
        with np.errstate(over="ignore"):
            triples = (w[:-2] * np.uint64(0x9E3779B97F4A7C15) + w[1:-1]) * np.uint64(0xD1342543DE82EF95) + w[2:] if len(w) > 2 else w
            triples = triples ^ (triples >> np.uint64(29))
        least = np.unique(triples * np.uint64(0xBF58476D1CE4E5B9))[:3].tolist()
        if not least or sum(h in seen for h in least) < min(2, len(least)):
            out.append(t)
            seen.update(least)
    return out


def train(texts: list[bytes], size: int) -> bytes:
    """The dictionary of one class from its texts' streams; near copies count once.

    Samples too small to be trained on are the dictionary themselves, their last ``size`` bytes.
    """
    import zstandard as zs

    texts = [t for t in _apart(texts) if t]
    try:
        return zs.train_dictionary(min(size, sum(map(len, texts)) // 2), texts, k=CODE, d=8).as_bytes()
    except (zs.ZstdError, ValueError):
        return b"".join(texts)[-size:]


class Distances(dict):
    """By how many bytes a window is shorter with the toxic dictionary; windows met before are not compressed again."""

    def __init__(self, toxic: bytes, ordinary: bytes):
        super().__init__()
        self.toxic, self.ordinary = compressor(toxic), compressor(ordinary)

    def __missing__(self, window: bytes) -> int:
        if len(self) >= 1 << 18:
            self.clear()
        out = self[window] = len(self.ordinary(window)) - len(self.toxic(window))
        return out


def features(words: bytes, distances: Distances) -> tuple[float, ...]:
    """The largest distance of a window; how many windows, and what share of them, have a clear one, by each measure."""
    size = CODE * WINDOW
    windows = [words[i : i + size] for i in range(0, max(1, len(words)), size)]
    gains = Counter(map(distances.__getitem__, windows))
    out = [float(max(0, *gains, 0))]
    for n in [*(sum(n for g, n in gains.items() if g >= least) for least in CLEAR), sum(n for g, n in gains.items() if g <= LOSS)]:
        out += [math.log1p(n), math.log1p(1000 * n / len(windows))]
    return tuple(out)


def calibrate(x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Weighted logistic regression with a small ridge, by Newton steps."""
    a = np.column_stack([np.ones(len(x)), x])
    beta = np.zeros(a.shape[1])
    ridge = np.diag([1e-3, *[0.05] * x.shape[1]])
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(a @ beta, -30, 30)))
        h = (a * (weight * np.maximum(p * (1 - p), 1e-6))[:, None]).T @ a + ridge
        beta += np.clip(np.linalg.solve(h, a.T @ (weight * (y - p)) - ridge @ beta), -2, 2)
    return beta


def fit(texts: list[str], labels: list[int], share: float = PRIOR) -> dict | None:
    """Dictionaries from three quarters of the sample, their size and the calibration from the rest.

    Where the rest has few toxic texts, both come from the whole sample, with the smallest dictionaries.
    ``share``: of toxic texts in the weighted calibration sample.
    """
    if len(set(labels)) < 2:
        return None
    codes = Codes()
    words = [stream(t, codes) for t in texts]
    y = np.array(labels, float)
    rest = np.arange(len(texts)) % 4 == 0
    sizes = SIZES
    if y[rest].sum() < 40:
        rest[:], sizes = True, SIZES[:1]
    learn = ~rest if not rest.all() else rest
    y = y[rest]
    weight = np.where(y == 1, share / max(y.mean(), 1e-9), (1 - share) / max(1 - y.mean(), 1e-9))
    best = None
    for size in sizes:
        toxic, ordinary = (train([w for w, own, k in zip(words, learn, labels, strict=True) if own and k == of], n) for of, n in ((1, size), (0, size * WIDER)))
        distances = Distances(toxic, ordinary)
        x = np.array([features(w, distances) for w, own in zip(words, rest, strict=True) if own])
        scale = np.maximum(x.max(axis=0), 1e-9)
        beta = calibrate(x / scale, y, weight)
        z = np.clip(beta[0] + (x / scale) @ beta[1:], -30, 30)
        loss = float((weight * np.logaddexp(0, np.where(y == 1, -z, z))).mean())
        if best is None or loss < best[0]:
            best = loss, {"toxic": toxic, "ordinary": ordinary, "scale": scale.tolist(), "beta": beta.tolist()}
    return best[1]


def _score(model: dict | None):
    schema = pa.schema([("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if model:
            distances, codes = Distances(model["toxic"], model["ordinary"]), Codes()
            beta = [model["beta"][0], *(c / s for c, s in zip(model["beta"][1:], model["scale"], strict=True))]
        for batch in (x.slice(at, 512) for x in batches for at in range(0, x.num_rows, 512)):
            scores = []
            for t in batch.column("_text"):
                z = beta[0] + sum(c * v for c, v in zip(beta[1:], features(stream(t.as_py() or "", codes), distances), strict=True)) if model else -math.inf
                scores.append(1 / (1 + math.exp(-max(-700.0, z))))
            rest = [c for c in batch.schema.names if c != "_text"]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in rest), pa.array(scores, schema[0].type)], names=[*rest, "score"])

    return run


def held_out():
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(3)) == 1, F.lit(True))


def learn(docs: DataFrame, labels: DataFrame) -> dict | None:
    """The model from labelled rows outside the held-out third."""
    told = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).where(~held_out())
    told = told.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    picked = None
    for k in (0, 1):
        some = told.where(F.col("toxic") == k).orderBy(F.xxhash64("doc_id"), "doc_id").limit(SAMPLE)
        picked = some if picked is None else picked.unionByName(some)
    rows = docs.where(F.col("text").isNotNull()).select("doc_id", "text").join(F.broadcast(picked), "doc_id")  # 2 x SAMPLE rows at most
    short = rows.where(F.length("text") <= LONGEST).select("doc_id", "toxic", "text")
    sample = sorted({r["doc_id"]: tuple(r) for r in short.collect()}.values(), key=lambda r: hashlib.md5(str(r[0]).encode()).digest())
    return fit([r[2] for r in sample], [r[1] for r in sample])


def score(docs: DataFrame, model: dict | None, keep: list[str]) -> DataFrame:
    """The columns ``keep`` of every row of ``docs`` and its score."""
    ship(docs.sparkSession)
    rows = docs.select(boxed(keep), F.col("text").alias("_text"))
    return unboxed(rows.mapInArrow(lean(_score(model)), StructType([rows.schema["_kept"], StructField("score", DoubleType())])), ["score"])


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = score(docs, learn(docs, table(spark, sf_dir, "labels")), ["doc_id"])
    return out.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
