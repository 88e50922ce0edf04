"""Operator 4: removal of repeated byte strings by bucket-pointer refinement.

A byte goes if a 100-byte string that covers it also starts earlier, in a smaller document or earlier in its own.

1. Initial buckets: of all q-grams only *anchors* are sorted, those whose hash is the least in some 100-byte window.
   Equal windows choose equal anchors, so every repeat is seen through one.  A bucket holds the anchors with one gram.
2. Within a bucket, anchors with the same bytes around them (all windows through the anchor) form a class: all
   but the first of a class are covered whole.  A bucket with one class is done; most are.
3. First members of the other classes are refined: their windows are split into runs of offsets, each with a new,
   longer bucket string (what its windows share) and a new class string (all they touch).  The same step runs on
   them, and again, until a bucket string is a single window.

All sorting is on hashes of 64 bits (bucket) and 128 bits (bucket and class).  Each text's copies inside one batch
are settled before the shuffle, so that a passage that a third of all documents share sends one row a batch, and
the sorted rows are read as a stream with constant memory.

Nulls and odd rows: a null text is empty; documents are ordered by doc_id, nulls first, and rows with one doc_id by
their text, so that of repeated rows the first stays whole; empty tables give empty results; other columns stay.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .common import boxed, durable, forget, lean, scratch_root, ship, table, unboxed

LENGTH, GRAM = 100, 24
WINDOWS = LENGTH - GRAM + 1
#: Offsets in a run, at each round of refinement.
RUNS = (16, 4, 1)
#: Bytes hashed together; longer texts are cut into pieces that overlap.
CHUNK, MARGIN = 1 << 17, 512
#: At most so many bytes of places or spans are broadcast to the texts; for more the texts are dealt by doc.
BROADCAST_BYTES = 64 << 20

ROWS = pa.schema([("core", pa.int64()), ("span", pa.int64()), ("doc", pa.int64()), ("pos", pa.int32()), ("low", pa.int32()), ("high", pa.int32()), ("start", pa.int32()), ("stop", pa.int32())])
ROWS_DDL = "core long, span long, doc long, pos int, low int, high int, start int, stop int"
U = np.uint64


class Hasher:
    """Hashes of any substring of a chunk, by two polynomials modulo 2**64 over random letters."""

    def __init__(self, size: int):
        rng = np.random.default_rng(20)
        self.letters = rng.integers(1, 1 << 63, (2, 256), dtype=U)
        bases = [0x9E3779B97F4A7C15, 0xD1342543DE82EF95]
        ones = np.ones(size + 1, U)
        self.up, self.down = [], []
        with np.errstate(over="ignore"):
            for base in bases:
                for into, b in ((self.up, base), (self.down, pow(base, -1, 1 << 64))):
                    powers = ones * U(b)
                    powers[0] = 1
                    into.append(np.multiply.accumulate(powers))

    def load(self, data: np.ndarray) -> None:
        self.sums = []
        for k in (0, 1):
            s = np.zeros(len(data) + 1, U)
            np.cumsum(self.letters[k][data] * self.up[k][: len(data)], out=s[1:])
            self.sums.append(s)

    def of(self, k: int, start, stop) -> np.ndarray:
        return mix((self.sums[k][stop] - self.sums[k][start]) * self.down[k][start])


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> U(30))) * U(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> U(27))) * U(0x94D049BB133111EB)
    return h ^ (h >> U(31))


def _sliding(x: np.ndarray, width: int, best) -> np.ndarray:
    """best(x[i], ..., x[i + width - 1]) for every i that has them all."""
    done = 1
    while 2 * done <= width:
        x = best(x[:-done], x[done:])
        done *= 2
    return best(x[: len(x) - (width - done)], x[width - done :]) if width > done else x


def _chunks(texts: list[bytes]) -> Iterator[list[tuple[int, int, int, int, int]]]:
    """Groups of pieces (text, from, to, own from, own to) of about CHUNK bytes; texts under LENGTH bytes have no windows."""
    group, size = [], 0
    for k, t in enumerate(texts):
        n = len(t)
        if n < LENGTH:
            continue
        for at in range(0, n, CHUNK):
            if at and n - at <= 0:
                break
            piece = (k, max(0, at - MARGIN), min(n, at + CHUNK + MARGIN), at, min(n, at + CHUNK))
            group.append(piece)
            size += piece[2] - piece[1]
            if size >= CHUNK:
                yield group
                group, size = [], 0
    if group:
        yield group


def _choosing(at: np.ndarray, gram: np.ndarray, least: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last start of the windows whose least gram each place in ``at`` is, the leftmost if equal.

    ``least`` falls into runs of one value; the run of a place is the nearest before it with its value.
    """
    begin = np.flatnonzero(np.r_[True, least[1:] != least[:-1]]) if len(least) else np.zeros(0, np.int64)
    value, end = least[begin], np.r_[begin[1:], len(least)] - 1
    run = np.searchsorted(begin, at, "right") - 1
    todo = np.arange(len(at))
    while len(todo := todo[(run[todo] >= 0) & (value[run[todo]] != gram[at[todo]])]):
        run[todo] -= 1
    order = np.lexsort((at, gram[at]))
    before = np.full(len(at), -1)
    same = gram[at[order[1:]]] == gram[at[order[:-1]]]
    before[order[1:][same]] = at[order[:-1][same]]
    return np.maximum.reduce([begin[run], at - WINDOWS + 1, before + 1]), np.minimum(end[run], at)


def _anchors(texts: list[bytes], hasher: Hasher) -> tuple[np.ndarray, ...]:
    """Text, place, bucket hash, class hash, offsets, and first and last byte of the context of each anchor."""
    found = []
    with np.errstate(over="ignore"):
        for group in _chunks(texts):
            data = np.frombuffer(b"".join(texts[k][a:b] for k, a, b, _, _ in group), np.uint8)
            sizes = np.array([b - a for _, a, b, _, _ in group])
            ends = np.cumsum(sizes)
            starts = ends - sizes
            hasher.load(data)
            n = len(data)
            gram = np.full(n, ~U(0), U)
            i = np.arange(n - GRAM + 1)
            gram[: n - GRAM + 1] = hasher.of(0, i, i + GRAM)
            whole = np.zeros(n, bool)
            for s, e in zip(starts, ends, strict=True):
                gram[e - GRAM + 1 : e] = ~U(0)
                whole[s : max(s, e - LENGTH + 1)] = True
            least = _sliding(gram, WINDOWS, np.minimum)
            least[~whole[: len(least)]] = 0
            padded = np.zeros(n + WINDOWS - 1, U)
            padded[WINDOWS - 1 : WINDOWS - 1 + len(least)] = least
            at = np.flatnonzero((_sliding(padded, WINDOWS, np.maximum) == gram) & (gram != ~U(0)))
            first, last = _choosing(at, gram, least)
            at, first, last = (x[first <= last] for x in (at, first, last))
            piece = np.searchsorted(ends, at, "right")
            text, begin, low, high = (np.array([g[c] for g in group])[piece] for c in (0, 1, 3, 4))
            shift = begin - starts[piece]
            own = (at + shift >= low) & (at + shift < high)
            at, text, shift, first, last = (x[own] for x in (at, text, shift, first, last))
            low, high = at - last, at - first
            span = hasher.of(1, first, last + LENGTH) ^ mix((low * 256 + high).astype(U))
            found.append((text, at + shift, gram[at], span, low, high, first + shift, last + LENGTH + shift))
    return tuple(np.concatenate(c) for c in zip(*found, strict=True)) if found else (np.empty(0, np.int64),) * 8


def merged(doc: np.ndarray, start: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, ...]:
    """Spans of each document with those that touch or overlap joined."""
    if not len(doc):
        return doc, start, stop
    order = np.lexsort((stop, start, doc))
    doc, start, stop = doc[order], start[order], stop[order]
    first = np.r_[True, doc[1:] != doc[:-1]]
    # Ends so far within the document, by lifting each document above the ones before.
    lift = np.cumsum(first) * (int(stop.max()) + 1)
    reach = np.maximum.accumulate(stop + lift)
    new = np.r_[True, start[1:] + lift[1:] > reach[:-1]]
    at = np.flatnonzero(new)
    last = np.r_[at[1:], len(doc)] - 1
    return doc[at], start[at], reach[last] - lift[last]


def _batch(core, span, doc, pos, low, high, start, stop) -> pa.RecordBatch:
    cols = [np.asarray(c).astype(np.uint64).view(np.int64) if k < 2 else c for k, c in enumerate((core, span, doc, pos, low, high, start, stop))]
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, ROWS, strict=True)], schema=ROWS)


def _covers(doc, start, stop) -> pa.RecordBatch:
    """Rows that carry spans to be removed along with the others; low is -1, and their bucket spreads them."""
    doc, start, stop = merged(doc, start, stop)
    with np.errstate(over="ignore"):
        core = mix(doc.astype(np.int64).view(U) * U(0x9E3779B97F4A7C15) + start.astype(U))
    none = np.full(len(doc), -1, np.int32)
    return _batch(core, np.zeros(len(doc), U), doc, start.astype(np.int32), none, none, start.astype(np.int32), stop.astype(np.int32))


def _settle(core, span, doc, pos, low, high, start, stop) -> Iterator[pa.RecordBatch]:
    """Of each class in a batch only its first member goes on; the others are covered."""
    if not len(core):
        return
    order = np.lexsort((pos, doc, span, core))
    core, span, doc, pos, low, high, start, stop = (x[order] for x in (core, span, doc, pos, low, high, start, stop))
    first = np.r_[True, (core[1:] != core[:-1]) | (span[1:] != span[:-1])]
    if not first.all():
        yield _covers(doc[~first], start[~first], stop[~first])
    for at in range(0, int(first.sum()), 65536):
        some = np.flatnonzero(first)[at : at + 65536]
        yield _batch(*(x[some] for x in (core, span, doc, pos, low, high, start, stop)))


def _initial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    hasher = Hasher(2 * CHUNK + 4 * MARGIN)
    for batch in batches:
        texts = [(t.as_py() or "").encode("utf-8", "surrogatepass") for t in batch.column("text")]
        text, pos, core, span, low, high, start, stop = _anchors(texts, hasher)
        if len(pos):
            doc = batch.column("doc").to_numpy()[text]
            yield from _settle(core, span, doc, pos, low, high, start, stop)


def _split(run: int):
    """Buckets and classes of runs of offsets, for the active places of each text."""

    def go(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, size = None, 0
        for batch in batches:
            parts = []
            for doc, text, packed in zip(batch.column("doc").to_pylist(), batch.column("text"), batch.column("packed").to_pylist(), strict=True):
                data = np.frombuffer((text.as_py() or "").encode("utf-8", "surrogatepass"), np.uint8)
                if len(data) > size:
                    size = max(len(data), 1 << 16)
                    hasher = Hasher(size)
                pos, low, high = np.frombuffer(packed, "<i4").reshape(3, -1).astype(np.int64)
                with np.errstate(over="ignore"):
                    hasher.load(data)
                    n = high // run - low // run + 1
                    k = np.repeat(np.arange(len(pos)), n)
                    begin = run * (low[k] // run + np.arange(len(k)) - np.repeat(np.cumsum(n) - n, n))
                    pos, va, vb = pos[k], np.maximum(begin, low[k]), np.minimum(begin + run - 1, high[k])
                    # The bucket string is that of the whole run, on one grid for all places; the class string is of the offsets here.
                    core = hasher.of(0, pos - begin, pos - begin - run + 1 + LENGTH) ^ mix((begin * 512 + run).astype(U))
                    start, stop = pos - vb, pos - va + LENGTH
                    span = hasher.of(1, start, stop) ^ mix((va * 512 + vb).astype(U))
                parts.append((core, span, np.full(len(pos), doc), pos, va, vb, start, stop))
            if parts:
                yield from _settle(*(np.concatenate(c) for c in zip(*parts, strict=True)))

    return go


def _sorted_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by bucket, class and place: covers, and the first of each class in buckets with several classes."""
    last = None  # the last row's (core, span), the first place of its class, and whether its bucket has several classes
    waiting = None  # the only class of the last bucket so far
    for batch in batches:
        core, span, doc, pos, low, high, start, stop = (batch.column(f.name).to_numpy() for f in ROWS)
        given = low < 0
        if given.any():
            yield batch.filter(pa.array(given))
            batch = batch.filter(pa.array(~given))
            core, span, doc, pos, low, high, start, stop = (x[~given] for x in (core, span, doc, pos, low, high, start, stop))
        n = len(core)
        if not n:
            continue
        new_core = np.r_[last is None or core[0] != last[0], core[1:] != core[:-1]]
        new_class = new_core | np.r_[last is None or span[0] != last[1], span[1:] != span[:-1]]
        head = np.maximum.accumulate(np.where(new_class, np.arange(n), -1))
        same = (doc == doc[head]) & (pos == pos[head])
        if head[0] < 0:
            own = head < 0
            same[own] = (doc[own] == last[2]) & (pos[own] == last[3])
        hit = ~new_class & ~same
        if hit.any():
            yield _covers(doc[hit], start[hit], stop[hit])
        firsts = np.flatnonzero(new_class)
        bucket = np.cumsum(new_core)  # 0: the bucket that the last batch ended in
        classes = np.bincount(bucket[firsts], minlength=bucket[-1] + 1)
        many = classes >= 2
        if not new_core[0]:
            many[0] = last[4] or classes[0] > 0
            if classes[0] and waiting is not None:
                yield waiting
        if new_core[0] or classes[0]:
            waiting = None
        if bucket[-1] > 0:
            waiting = None
        go = firsts[many[bucket[firsts]]]
        if len(go):
            yield batch.take(pa.array(go))
        k = head[-1]
        first_place = (doc[k], pos[k]) if k >= 0 else (last[2], last[3])
        if bucket[-1] > 0 and not many[bucket[-1]]:
            waiting = batch.take(pa.array(firsts[-1:]))
        last = (core[-1], span[-1], *first_place, bool(many[bucket[-1]]))


def refine(rows: DataFrame) -> DataFrame:
    """One round: buckets are brought together and their classes told apart."""
    dealt = rows.repartition("core").sortWithinPartitions("core", "span", "doc", "pos")
    return durable(dealt.mapInArrow(lean(_sorted_buckets), ROWS_DDL))


class Texts:
    """Rows (doc, text, ...) that are joined by doc several times.

    What is joined is broadcast if it is few enough bytes.  Else the texts are dealt by doc once, into a bucketed table in the
    shared folder, and this and later joins move only the other side.
    """

    def __init__(self, rows: DataFrame):
        self.rows, self.dealt = rows, False

    def join(self, found: DataFrame, how: str) -> DataFrame:
        """With a stored table of (doc, packed numbers)."""
        size = found.agg(F.coalesce(F.sum(F.length("packed") + 64), F.lit(0))).first()[0]
        if size <= BROADCAST_BYTES:
            return self.rows.join(F.broadcast(found), "doc", how)
        if not self.dealt:
            spark = self.rows.sparkSession
            n, name = int(spark.conf.get("spark.sql.shuffle.partitions")), f"texts_{uuid.uuid4().hex}"
            dealt = self.rows.repartition(n, "doc")
            dealt.write.bucketBy(n, "doc").sortBy("doc").option("path", f"{scratch_root(spark)}/tables/{name}").option("compression", "zstd").saveAsTable(name)
            self.rows, self.dealt = spark.table(name), True
        return self.rows.join(found.hint("merge"), "doc", how)


def _pack(columns: list[str], join: bool):
    """Lists of numbers as bytes, after joining spans that touch if ``join``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for entries in batch.column("list"):
                cols = [entries.values.field(c).to_numpy() for c in columns]
                if join:
                    cols = merged(np.zeros(len(cols[0]), np.int64), *(c.astype(np.int64) for c in cols))[1:]
                out.append(np.stack(cols).astype("<i4").tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("doc"), pa.array(out, pa.binary())], names=["doc", "packed"])

    return run


def _by_document(rows: DataFrame, columns: list[str], join: bool = False) -> DataFrame:
    lists = rows.groupBy("doc").agg(F.collect_list(F.struct(*columns)).alias("list"))
    return durable(lists.mapInArrow(lean(_pack(columns, join)), "doc long, packed binary"))


def repeated_spans(texts: Texts) -> DataFrame:
    """Stored rows (doc, packed starts and stops) of the bytes to remove; ``texts`` has doc, all different, and text."""
    ship(texts.rows.sparkSession)
    rounds = [refine(texts.rows.select("doc", "text").mapInArrow(lean(_initial), ROWS_DDL))]
    for run in RUNS:
        active = _by_document(rounds[-1].where("low >= 0"), ["pos", "low", "high"])
        rounds.append(refine(texts.join(active, "inner").select("doc", "text", "packed").mapInArrow(lean(_split(run)), ROWS_DDL)))
        forget(active)
    spans = rounds[0].where("low < 0")
    for r in rounds[1:]:
        spans = spans.unionByName(r.where("low < 0"))
    out = _by_document(spans, ["start", "stop"], join=True)
    forget(*rounds)
    return out


def keyed(docs: DataFrame) -> DataFrame:
    """``docs`` with ``doc``, a number that orders them: doc_id itself where it is null nowhere and never repeated."""
    ids = docs.select(F.col("doc_id").cast("long").alias("doc"))
    odd = ids.groupBy("doc").count().where("doc IS NULL OR count > 1")
    if odd.isEmpty():
        return docs.withColumn("doc", F.col("doc_id").cast("long"))
    dealt = docs.repartitionByRange(F.col("doc_id"), F.col("text")).sortWithinPartitions("doc_id", "text")
    return durable(dealt.withColumn("doc", F.monotonically_increasing_id()))


def _cut(with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for text, packed in zip(batch.column("text"), batch.column("packed").to_pylist(), strict=True):
                data = (text.as_py() or "").encode("utf-8", "surrogatepass")
                kept, at, removed, count = [], 0, 0, 0
                for a, b in np.frombuffer(packed or b"", "<i4").reshape(2, -1).T.tolist():
                    kept.append(data[at:a])
                    at, removed, count = b, removed + b - a, count + 1
                kept.append(data[at:])
                left = b"".join(kept)
                rows.append((len(data), removed, count, hashlib.sha256(left).hexdigest(), *([left.decode("utf-8", "ignore")] * with_text)))
            rest = [c for c in batch.schema.names if c not in ("text", "packed")]
            types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            made = [pa.array(c, t) for c, t in zip(zip(*rows), types, strict=False)] if rows else []
            if rows:
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in rest), *made], names=[*rest, "n_bytes", "n_removed", "n_spans", "kept_sha256", *(["kept_text"] * with_text)])

    return run


def remove_repeats(docs: DataFrame, keep: list[str], with_text: bool = False) -> DataFrame:
    """The columns ``keep`` of each document, its sizes and digest, and what is left of its text if asked."""
    texts = Texts(keyed(docs.select(boxed(keep), "doc_id", "text")).select("doc", "text", "_kept"))
    spans = repeated_spans(texts)
    rows = texts.join(spans, "left").select("_kept", "text", "packed")
    made = StructType().add(rows.schema["_kept"]).add("n_bytes", "long").add("n_removed", "long").add("n_spans", "long").add("kept_sha256", "string")
    made = made.add("kept_text", "string") if with_text else made
    return unboxed(rows.mapInArrow(lean(_cut(with_text)), made), made.names[1:])


def op4_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents"), ["doc_id"])
