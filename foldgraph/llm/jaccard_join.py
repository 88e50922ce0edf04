"""Operator 9: exact Jaccard join of documents' 5-word shingle sets, and its connected components.

Jaccard distance is a metric, but unrelated documents all lie at distance 1 from one another and from any pivot
document, so regions around pivot documents alone would hold everything.  Regions are made in three steps, each
exact; a step passes on only what it can't tell apart.

1. Equal sets are one class.  The pivots are single shingles: a set lies in the regions of its first shingles in a fixed
   order, and is repeated into as many regions as a partner at distance 0.2 or less can reach (a fifth of its
   shingles, and ``extra`` more).  Such a pair then meets in at least ``needed`` regions, so of the pairs
   of a small region only those that meet so often, in regions of all kinds, go on to exact comparison.
2. A set with too many of its regions overfull is dealt again with the others of its kind, rarest shingles first.
3. What is left lies in clusters of many near copies.  There documents are pivots: one comparison of a pivot with
   its cluster links all within 0.2; only documents outside the largest component become pivots in turn, and compare
   only with those that the triangle inequality leaves in reach.

Nulls and odd rows: a null or empty text has no shingles and is a component by itself; a text of one to four words
has one shingle, the whole sequence; repeated rows are linked; rows that repeat a doc_id, or have none, are told
apart by their text and keep the doc_id they have, and a component is called by its least doc_id; an empty table gives
no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable, lean, lookup, ship, small, table
from .components import connected
from .suffix_dedup import U, keyed, mix

WORDS = 5
#: A pair links if MOST times its intersection is at least LEAST times its union (fixed values).
MOST, LEAST = 100, 80
#: Regions of more sets than this are overfull.
REGION = 16
EXTRA = 4
#: Clusters of more sets, or more shingles, than this are compared in parts of about so many.
PART, PART_SHINGLES = 8192, 1 << 21
#: Rows of ids broadcast to the texts, at most.
BROADCAST_IDS = 2_000_000
SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def least_overlap(n):
    """Shingles that a set of n shares with any partner, at least."""
    return -(-LEAST * n // MOST)


def extra(n):
    return n // 25 + EXTRA


def prefix(n):
    return np.minimum(n, n - least_overlap(n) + 1 + extra(n))


def needed(n, m):
    """Regions in which two sets of these sizes meet, at least, if they link."""
    return np.minimum(1 + np.minimum(extra(n), extra(m)), least_overlap(np.maximum(n, m)))


class Words(dict):
    """The hash of each word met so far, of its letters by a cryptographic digest; forgotten when they are many."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= 1 << 19:
            self.clear()
        code = self[word] = int.from_bytes(hashlib.blake2b(word, digest_size=8).digest(), "little")
        return code


def shingle_sets(texts: list[str | None]) -> Iterator[np.ndarray]:
    """The sorted hashes of each text's distinct shingles."""
    known = Words()
    with np.errstate(over="ignore"):
        for t in texts:
            words = (t or "").encode("utf-8", "surrogatepass").lower().split()  # of bytes: A to Z, and the six blanks alone
            word = np.fromiter(map(known.__getitem__, words), U, len(words))
            k = len(word) - WORDS + 1
            if k > 0:
                joined = word[:k].copy()
                for i in range(1, WORDS):
                    joined = mix(joined * U(0x9E3779B97F4A7C15) + word[i : k + i])
                yield np.unique(joined)
            elif len(word):
                one = mix(U(len(word)) + word[:1])
                for w in range(1, len(word)):
                    one = mix(one * U(0xD1342543DE82EF95) + word[w : w + 1])
                yield one
            else:
                yield np.zeros(0, U)


def _slices(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def _classes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in _slices(batches):
        sets = [(len(s), hashlib.blake2b(s.tobytes(), digest_size=16).digest()) for s in shingle_sets([t.as_py() for t in batch.column("text")])]
        yield pa.RecordBatch.from_arrays([batch.column("doc"), pa.array([n for n, _ in sets], pa.int64()), pa.array([d for _, d in sets], pa.binary())], names=["doc", "n", "digest"])


def _prefix_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in _slices(batches):
        sets = list(shingle_sets([t.as_py() for t in part.column("text")]))
        n = np.array([len(s) for s in sets])
        k = prefix(n)
        key = np.concatenate([s[:m] for s, m in zip(sets, k, strict=True)])
        yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(np.repeat(part.column("doc").to_numpy(), k)), pa.array(np.repeat(n, k).astype(np.int32))], names=["key", "doc", "n"])


def _set_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in _slices(batches):
        sets = [s.view(np.int64) for s in shingle_sets([t.as_py() for t in part.column("text")])]
        yield pa.RecordBatch.from_arrays([part.column("doc"), pa.array(sets, pa.list_(pa.int64()))], names=["doc", "set"])


MET = "a long, b long, n int, m int, times int, key long"
MET_SCHEMA = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("n", pa.int32()), ("m", pa.int32()), ("times", pa.int32()), ("key", pa.int64())])


def _regions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by key: the pairs of sets that meet in small regions, counted; rows of overfull regions with times 0."""
    held = None  # rows of the last region so far, at most REGION + 1 of them unless it is overfull
    over = None  # key of a region known to be overfull

    def done(key, doc, n) -> Iterator[pa.RecordBatch]:
        nonlocal over
        if not len(key):
            return
        begin = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        size = np.diff(np.r_[begin, len(key)])
        full = size > REGION
        if over is not None and key[0] == over:
            full[0] = True
        hot = np.repeat(full, size)
        if hot.any():
            yield met(doc[hot], doc[hot], n[hot], n[hot], np.zeros(hot.sum(), np.int32), key[hot])
        pairs = []
        for k in range(2, REGION + 1):
            at = begin[(size == k) & ~full]
            if len(at):
                i, j = np.triu_indices(k, 1)
                pairs.append(((at[:, None] + i).ravel(), (at[:, None] + j).ravel()))
        if pairs:
            i, j = (np.concatenate(p) for p in zip(*pairs, strict=True))
            fit = MOST * np.minimum(n[i], n[j]).astype(np.int64) >= LEAST * np.maximum(n[i], n[j]).astype(np.int64)
            i, j = i[fit], j[fit]
            order = np.lexsort((doc[j], doc[i]))
            i, j = i[order], j[order]
            if len(i):
                new = np.flatnonzero(np.r_[True, (doc[i[1:]] != doc[i[:-1]]) | (doc[j[1:]] != doc[j[:-1]])])
                times = np.diff(np.r_[new, len(i)])
                i, j = i[new], j[new]
                yield met(doc[i], doc[j], n[i], n[j], times, np.zeros(len(i), np.int64))

    def met(*cols) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, MET_SCHEMA, strict=True)], schema=MET_SCHEMA)

    for batch in batches:
        cols = [batch.column(c).to_numpy() for c in ("key", "doc", "n")]
        if held is not None:
            cols = [np.r_[a, b] for a, b in zip(held, cols, strict=True)]
        key, doc, n = cols
        if not len(key):
            continue
        fresh = np.r_[True, (key[1:] != key[:-1]) | (doc[1:] != doc[:-1])]
        key, doc, n = key[fresh], doc[fresh], n[fresh]
        tail = int(np.searchsorted(key, key[-1]))
        if tail:
            yield from done(key[:tail], doc[:tail], n[:tail])
            over = None
        held = [key[tail:], doc[tail:], n[tail:]]
        if len(held[0]) > 4 * REGION:
            over = held[0][0]
            yield from done(*(h[:-1] for h in held))
            held = [h[-1:] for h in held]
    if held is not None:
        yield from done(*held)


def _threshold(n: Column) -> Column:
    """Overfull regions from which on a set may have a partner that it meets only there."""
    least = F.ceil(n * LEAST / MOST)
    return F.least(1 + F.floor(least / 25) + EXTRA, least)


def meet(rows: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Stored candidate pairs (a, b) of rows (key, doc, n), stored sets (doc, n, c) left over, and rows of overfull regions."""
    met = durable(rows.repartition("key").sortWithinPartitions("key", "doc").mapInArrow(lean(_regions), MET))
    crowded = met.where("times = 0").select("key", F.col("a").alias("doc"), "n")
    count = durable(crowded.groupBy("doc").agg(F.count(F.lit(1)).alias("c"), F.first("n").alias("n")))
    pairs = met.where("times > 0").groupBy("a", "b").agg(F.first("n").alias("n"), F.first("m").alias("m"), F.sum("times").alias("times"))
    near = count if not small(count, BROADCAST_IDS) else F.broadcast(count)
    pairs = pairs.join(near.select(F.col("doc").alias("a"), F.col("c").alias("ca")), "a", "left").join(near.select(F.col("doc").alias("b"), F.col("c").alias("cb")), "b", "left")
    shared = F.least(F.coalesce("ca", F.lit(0)), F.coalesce("cb", F.lit(0)))
    most, least = F.greatest("n", "m"), F.least("n", "m")
    need = F.least(1 + F.floor(least / 25) + EXTRA, F.ceil(most * LEAST / MOST))
    pairs = durable(pairs.where(F.col("times") >= need - shared).select("a", "b"))
    return pairs, durable(count.where(F.col("c") >= _threshold(F.col("n")))), crowded


def linked(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Of candidate pairs those that link, by exact comparison."""
    a = sets.select(F.col("doc").alias("a"), F.col("set").alias("x"))
    b = sets.select(F.col("doc").alias("b"), F.col("set").alias("y"))
    both = F.size(F.array_intersect("x", "y"))
    return pairs.join(a, "a").join(b, "b").where(MOST * both >= LEAST * (F.size("x") + F.size("y") - both)).select("a", "b")


def cluster_links(docs: np.ndarray, sets: list[np.ndarray], pivots: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Links that connect what is connected among the sets, by pivots; only pairs with one of ``pivots`` if given."""
    m = len(docs)
    n = np.array([len(s) for s in sets])
    flat, begin = np.concatenate(sets), np.cumsum(n) - n
    values, flat = np.unique(flat, return_inverse=True)
    group = np.arange(m)
    done, known, links = np.zeros(m, bool), [], []
    allowed = np.ones(m, bool) if pivots is None else pivots
    while True:
        size = np.bincount(group, minlength=m)
        open_ = ~done & allowed & ((group != size.argmax()) if pivots is None and len(known) else True)
        if not open_.any():
            return links
        # The first pivot is the set whose shingles are commonest; later ones come from the largest component left.
        if not known:
            common = np.bincount(flat, minlength=len(values))
            score = np.add.reduceat(common[flat], begin) / n
        else:
            score = size[group]
        p = int(np.where(open_, score, -1).argmax())
        near = group != group[p]
        for d in known:
            near &= np.abs(d - d[p]) <= 1 - LEAST / MOST + 1e-9
        if not known:
            near[:] = True
        has = np.zeros(len(values), bool)
        has[flat[begin[p] : begin[p] + n[p]]] = True
        if near.all() or near.sum() > m // 4:
            both = np.add.reduceat(has[flat].astype(np.int64), begin)
            union = n + n[p] - both
            if len(known) < 64:
                known.append(1 - both / union)
            hit = near & (MOST * both >= LEAST * union)
        else:
            hit = np.zeros(m, bool)
            for x in np.flatnonzero(near):
                both = int(has[flat[begin[x] : begin[x] + n[x]]].sum())
                hit[x] = MOST * both >= LEAST * (n[x] + n[p] - both)
        done[p] = True
        for x in np.flatnonzero(hit):
            if group[x] != group[p]:
                links.append((int(docs[p]), int(docs[x])))
                group[group == group[x]] = group[p]


def _clusters(found: pa.Table) -> pa.Table:
    docs = found.column("doc").to_numpy()
    sets = [s.values.to_numpy() for s in found.column("set")]
    own = found.column("own").to_numpy()
    links = cluster_links(docs, sets, None if own.all() else ~own)
    return pa.table({"a": pa.array([a for a, _ in links], pa.int64()), "b": pa.array([b for _, b in links], pa.int64())})


def cluster_join(crowded: DataFrame, left: DataFrame, sets: DataFrame) -> DataFrame:
    """Links of sets that meet in overfull regions: each cluster by pivots, large ones in parts.

    In a cluster of more than PART sets a pivot links what is near; of the rest each is compared with every part.
    """
    rows = crowded.join(left.select("doc", "c"), "doc")
    first = durable(rows.groupBy("key").agg(F.min("doc").alias("b")))
    label = connected(lookup(rows, first, ["key"]).select(F.col("doc").alias("a"), "b").distinct())
    members = durable(label.select(F.col("node").alias("doc"), "label").join(left.select("doc", F.col("c") / F.col("n")), "doc").toDF("doc", "label", "share"))
    members = members.join(left.select("doc", "n"), "doc")
    parts = F.ceil(F.greatest(F.count(F.lit(1)) / PART, F.sum("n") / PART_SHINGLES)).cast("long")
    sizes = members.groupBy("label").agg(parts.alias("parts"), F.max_by("doc", F.struct("share", "doc")).alias("pivot"))
    members = members.drop("n").join(sizes, "label").join(sets, "doc")
    here = members.where("parts <= 1").select("label", F.lit(0).cast("long").alias("part"), "doc", "set", F.lit(True).alias("own"))
    links = here.groupBy("label", "part").applyInArrow(_clusters, "a long, b long")
    big = members.where("parts > 1")
    if big.isEmpty():
        return links
    pivot = sets.select(F.col("doc").alias("pivot"), F.col("set").alias("y"))
    both = F.size(F.array_intersect("set", "y"))
    big = durable(big.join(pivot, "pivot").withColumn("near", MOST * both >= LEAST * (F.size("set") + F.size("y") - both)).drop("y"))
    parts = F.col("parts")
    rest = big.where("NOT near").select("label", F.explode(F.sequence(F.lit(0).cast("long"), parts - 1)).alias("part"), "doc", "set", F.lit(False).alias("own"))
    each = big.select("label", F.pmod(F.xxhash64("doc"), parts).alias("part"), "doc", "set", F.lit(True).alias("own"))
    more = each.join(rest.select("label", "part").distinct(), ["label", "part"], "left_semi").unionByName(rest)
    return links.unionByName(big.where("near").select(F.col("doc").alias("a"), F.col("pivot").alias("b"))).unionByName(more.groupBy("label", "part").applyInArrow(_clusters, "a long, b long"))


def _only(texts: DataFrame, ids: DataFrame) -> DataFrame:
    """Texts of the given documents; the ids are broadcast only if they are few."""
    return texts.join(F.broadcast(ids) if small(ids, BROADCAST_IDS) else ids, "doc", "left_semi")


def near_duplicates(texts: DataFrame) -> DataFrame:
    """Rows (doc, n_shingles, label) of texts (doc, text); the label is the least doc of the component."""
    ship(texts.sparkSession)
    classes = durable(texts.mapInArrow(lean(_classes), "doc long, n long, digest binary"))
    reps = durable(classes.where("n > 0").groupBy("digest").agg(F.min("doc").alias("doc")))
    ids = reps.select("doc")
    pairs, left, _ = meet(_only(texts, ids).mapInArrow(lean(_prefix_rows), "key long, doc long, n int"))
    wanted = durable(pairs.select(F.col("a").alias("doc")).unionByName(pairs.select(F.col("b").alias("doc"))).unionByName(left.select("doc")).distinct())
    sets = durable(_only(texts, wanted).mapInArrow(lean(_set_rows), "doc long, set array<long>"))
    # Again, with the sets left over, rarest shingles first.
    again = sets.join(left.select("doc"), "doc", "left_semi")
    each = again.select("doc", F.explode("set").alias("key"))
    ranked = each.join(each.groupBy("key").agg(F.count(F.lit(1)).alias("df")), "key").groupBy("doc").agg(F.sort_array(F.collect_list(F.struct("df", "key"))).alias("s"))
    n = F.size("s")
    length = F.least(n, n - F.ceil(n * LEAST / MOST) + 1 + F.floor(n / 25) + EXTRA).cast("int")
    second, clustered, crowded = meet(ranked.select("doc", n.alias("n"), F.explode(F.slice("s", F.lit(1), length)).alias("k")).select(F.col("k.key").alias("key"), "doc", "n"))
    links = linked(pairs.unionByName(second).distinct(), sets)
    if not clustered.isEmpty():
        links = links.unionByName(cluster_join(crowded, clustered, sets))
    label = connected(durable(links)).select(F.col("node").alias("rep"), "label")
    kinds = reps.withColumnRenamed("doc", "rep").join(label, "rep", "left").select("digest", F.coalesce("label", "rep").alias("label"))
    out = classes.join(kinds, "digest", "left").select("doc", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("label")).otherwise(F.col("doc")).alias("label"))
    return out


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return components(table(spark, sf_dir, "documents").select("doc_id", "text"))


def components(docs: DataFrame) -> DataFrame:
    """Rows (doc_id, n_shingles, component_id), one for each of ``docs``; component_id is the least doc_id of the component,
    null only where all its rows lack one."""
    numbered = keyed(docs)
    found = near_duplicates(numbered.select("doc", "text"))
    if numbered.where(~F.col("doc").eqNullSafe(F.col("doc_id").cast("long"))).isEmpty():
        return found.select(F.col("doc").alias("doc_id"), "n_shingles", F.col("label").alias("component_id"))
    rows = durable(found.join(numbered.select("doc", "doc_id"), "doc").select("doc_id", "n_shingles", "label"))
    least = durable(rows.groupBy("label").agg(F.min("doc_id").alias("component_id")))
    return lookup(rows, least, ["label"]).select("doc_id", "n_shingles", "component_id")


SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') ws FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) >= 5 THEN list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i+4], ' ')) WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) g FROM w),
n AS (SELECT doc_id, count(*) n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id a, b.doc_id b, count(*) i FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
l AS MATERIALIZED (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * i >= 80 * (x.n + y.n - i)),
r AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a)
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT n_shingles, least(w.doc_id, coalesce(min(r.b), w.doc_id)) component_id
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN r ON r.a = w.doc_id GROUP BY w.doc_id, n.n
"""
