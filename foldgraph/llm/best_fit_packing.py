"""Operator 10: best-fit packing planned over a histogram of lengths.

1. One pass turns each text into token ids and cuts documents longer than a sequence; only the pieces' lengths and
   checksums go on.
2. ``plan`` runs best-fit, longest first, over (length, count), with the very sequences that best-fit piece by piece would
   fill: the tightest room takes a length until it is too small for it, then the next tightest, then new sequences.  It
   gives slots: so many pieces of a length, by their rank, go to consecutive sequences, so many to each.  Their number
   follows the lengths and rooms that there are, both under the capacity, and not the documents.
3. Pieces get a rank within their length (counted by length and bucket, so a length that a third of all pieces have
   is dealt over many tasks: a ``PARTS``-th of all pieces is ranked together, ``LEAST`` of them at least) and take their slots by a search in the plan.

Nulls and odd rows: a null or empty text is the end token alone; repeated rows are packed each on their own;
a null ``doc_id`` stays null; an empty table gives no pieces; ``pack`` keeps all other columns, and one called as
its own two gets ``_in`` behind it.
"""

from __future__ import annotations

import bisect
import re
import sys
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .common import boxed, durable, ship, table, unboxed

CAPACITY, END = 4096, 1
VOCABULARY = "word_bpe_49k.json"
#: Words kept with their ids in each Python worker, at most.
CACHED_WORDS = 600_000
#: Into how many groups the pieces are dealt for their ranks, about, and how many pieces a group has at least.
PARTS, LEAST = 4096, 250

#: Texts of these characters alone are split here, at the vocabulary's own boundaries; all others go through the library.
_PLAIN = re.compile(r"[\t\n\r\x20-\x7e\xa1-\xff]*")
_SPLIT = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zªµºß-öø-ÿ]+|[0-9²³¹¼-¾]|[^\sa-zªµºß-öø-ÿ0-9²³¹¼-¾]+")


class Encoder:
    """Ids of texts as little-endian 32-bit numbers, equal to the library's; most words come from a bounded cache."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.words: dict[str, bytes] = {}

    def _ids(self, texts: list[str]) -> list[bytes]:
        found = self.library.encode_batch_fast(texts, add_special_tokens=False)
        if sys.byteorder == "little" and array("I").itemsize == 4:
            return [array("I", e.ids).tobytes() for e in found]
        return [np.array(e.ids, "<u4").tobytes() for e in found]

    def encode(self, text: str) -> bytes:
        if not _PLAIN.fullmatch(text) or "<|" in text:
            return self._ids([text])[0]
        words = _SPLIT.findall(text.lower())
        known = self.words
        if new := list(set(words).difference(known)):
            if len(known) > CACHED_WORDS:
                known.clear()
                new = list(set(words))
            known.update(zip(new, self._ids(new), strict=True))
        return b"".join(map(known.__getitem__, words))


def encoder(vocabulary: str) -> Encoder:
    """One encoder for each worker process, kept in the library's module so that later tasks find it."""
    import os

    import tokenizers

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    kept = tokenizers.__dict__.setdefault("_kept_encoders", {})
    if vocabulary not in kept:
        path = vocabulary
        if not os.path.isabs(path):
            from foldgraph import _tokenizer_assets

            path = _tokenizer_assets.path(vocabulary)
        kept[vocabulary] = Encoder(path)
    return kept[vocabulary]


PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def _pieces(vocabulary: str, capacity: int, with_ids: bool):
    schema = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), *([("ids", pa.list_(pa.int32()))] * with_ids)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, end = encoder(vocabulary), np.array([END], "<u4").tobytes()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part, rows = batch.slice(at, 256), []
                for doc_id, text in zip(part.column("doc_id").to_pylist(), part.column("text"), strict=True):
                    ids = code.encode(text.as_py() or "") + end
                    for k in range(0, len(ids), 4 * capacity):
                        piece = ids[k : k + 4 * capacity]
                        rows.append((doc_id, k // (4 * capacity), k // 4, len(piece) // 4, zlib.crc32(piece), *([np.frombuffer(piece, "<i4")] * with_ids)))
                yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*rows), schema, strict=True)], schema=schema)

    return run


def pieces(docs: DataFrame, vocabulary: str = VOCABULARY, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """Each document's token ids cut at ``capacity``: place, length and checksum, and the ids if asked."""
    ship(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long"), "text")
    return rows.mapInArrow(_pieces(vocabulary, capacity, with_ids), PIECES + ", ids array<int>" * with_ids)


def plan(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int]]:
    """Best-fit, longest first, over counts of lengths.

    Gives slots (length, first rank, pieces in each sequence, first sequence, offset): pieces of that length with ranks from
    the first on, up to the next slot's, go to sequences from the first on, one after another from that offset.
    Sequences with the same room are kept as ranges of numbers, so a step fills a whole range.
    """
    slots: list[tuple[int, int, int, int, int]] = []
    rooms: list[int] = []  # sorted, those with a range
    ranges: dict[int, list[tuple[int, int]]] = {}  # room: (first sequence, how many)
    made = 0

    def give(room: int, first: int, n: int) -> None:
        if room <= 0 or not n:
            return
        if room not in ranges:
            bisect.insort(rooms, room)
            ranges[room] = []
        ranges[room].append((first, n))

    for length in sorted(counts, reverse=True):
        left, rank = counts[length], 0
        while left:
            at = bisect.bisect_left(rooms, length)
            if at < len(rooms):
                room = rooms[at]
                first, n = ranges[room].pop()
                if not ranges[room]:
                    del ranges[room], rooms[at]
            else:
                room, first, n = capacity, made, -(-left // (capacity // length))
                made += n
            each = room // length
            full = min(n, left // each)
            some = left - full * each if full < n else 0  # in the sequence after the full ones
            slots.append((length, rank, each, first, capacity - room))
            give(room - each * length, first, full)
            if some:
                give(room - some * length, first + full, 1)
            give(room, first + full + (some > 0), n - full - (some > 0))
            left, rank = left - full * each - some, rank + full * each + some
    return slots


def _place(slots: np.ndarray):
    """Searches each piece's slot in the plan, sorted by length and first rank."""
    by_length = {int(n): slots[a:b] for n, a, b in zip(*(lambda u: (u[0], u[1], [*u[1][1:], len(slots)]))(np.unique(slots[:, 0], return_index=True)), strict=True)} if len(slots) else {}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = (batch.column(c).to_numpy() for c in ("length", "rank"))
            sequence, offset = np.empty_like(length), np.empty_like(length)
            for n in np.unique(length):
                mine, own = length == n, by_length[int(n)]
                k = np.searchsorted(own[:, 1], rank[mine], "right") - 1
                nth, each = rank[mine] - own[k, 1], own[k, 2]
                sequence[mine] = own[k, 3] + nth // each
                offset[mine] = own[k, 4] + nth % each * n
            yield pa.RecordBatch.from_arrays([batch.column("_kept"), pa.array(sequence), pa.array(offset)], names=["_kept", "sequence_id", "offset"])

    return run


def pack(cut: DataFrame, capacity: int = CAPACITY, deal: int | None = None) -> DataFrame:
    """``sequence_id`` and ``offset`` for stored pieces (``doc_id``, ``piece``, ``length`` and any other columns)."""
    spark = cut.sparkSession
    rows = cut.select(boxed(cut.columns), "doc_id", "piece", F.col("length").cast("long").alias("length"), F.xxhash64(*[c for c, t in cut.dtypes if t in ("bigint", "int", "string")]).alias("hash"))
    counts = {r["length"]: r["n"] for r in rows.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # capacity rows at most
    deal = deal or max(LEAST, sum(counts.values()) // PARTS)
    deals = spark.createDataFrame([(length, -(-n // deal)) for length, n in counts.items()], "length long, deals long")
    dealt = rows.join(F.broadcast(deals), "length").withColumn("bucket", F.pmod("hash", "deals")).drop("hash", "deals")
    starts: dict[tuple[int, int], int] = {}
    at: dict[int, int] = {}
    for length, bucket, n in sorted(tuple(r) for r in dealt.join(F.broadcast(deals.where("deals > 1").select("length")), "length", "left_semi").groupBy("length", "bucket").count().collect()):  # capacity + PARTS rows at most, about
        starts[length, bucket] = at.get(length, 0)
        at[length] = at.get(length, 0) + n
    slots = np.array(sorted(plan(counts, capacity)), dtype=np.int64).reshape(-1, 5)

    def ranked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            first = [starts.get(k, 0) for k in zip(batch.column("length").to_pylist(), batch.column("bucket").to_pylist(), strict=True)]
            names = batch.schema.names
            yield batch.set_column(names.index("rank"), "rank", pc.add(batch.column("rank"), pa.array(first, pa.int64())))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return _place(slots)(ranked(batches))

    w = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece")
    ranks = dealt.withColumn("rank", F.row_number().over(w).cast("long") - 1).select("_kept", "length", "bucket", "rank")
    made = StructType([ranks.schema["_kept"]]).add("sequence_id", "long").add("offset", "long")
    return unboxed(ranks.mapInArrow(run, made), ["sequence_id", "offset"])


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(durable(pieces(table(spark, sf_dir, "documents"))))
