"""The training-data operators against SQL, brute force, round trips and held-out accuracy, and on awkward rows."""

import hashlib
import itertools
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from foldgraph.llm import best_fit_packing as packing
from foldgraph.llm import chat_format as chat
from foldgraph.llm import components, registry
from foldgraph.llm import jaccard_join as jaccard
from foldgraph.llm import quality_rules as quality
from foldgraph.llm import source_mixing as mixing
from foldgraph.llm import suffix_dedup as suffix
from foldgraph.llm import toxicity
from foldgraph.llm import url_filters as urls
from foldgraph.llm import vector_forest as forest
from foldgraph.llm import warc_fixity as warc

from ..conftest import oracle_rows, rows_of
from .conftest import prose

WORD = re.compile(r"[^\x20\x09-\x0d]+")


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_equals_sql(name, spark, sf, database):
    df = registry.queries()[name](spark, sf)
    columns, expected = oracle_rows(database, registry.oracle_sql()[name])
    assert sorted(df.columns) == columns
    assert rows_of(df) == expected


# 1


def by_hand(text):
    t = text or ""
    w = WORD.findall(t)
    lines = [x for x in t.split("\n") if WORD.search(x)]
    seen = {}
    for i in range(len(w) - 2):
        seen.setdefault(tuple(w[i : i + 3]), []).append(i)
    covered = {p for at in seen.values() if len(at) > 1 for i in at for p in (i, i + 1, i + 2)}
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(covered)


def test_quality_measures(awkward):
    rows = quality.document_rules(awkward, ["doc_id", "text"]).collect()
    assert len(rows) == awkward.count()
    for r in rows:
        assert tuple(r[m] for m in quality.MEASURES) == by_hand(r["text"])


def test_quality_awkward(awkward, empty):
    out = quality.apply_rules(awkward, ["doc_id", "n", "host"])
    assert out.count() == awkward.count() and out.where("kept AND base_failed").count() == 0
    assert quality.apply_rules(empty, ["doc_id"]).count() == 0


def test_bad_host_is_refused(spark):
    good, bad = prose(1, 80), "x"
    docs = spark.createDataFrame([(i, good if i % 10 or i < 100 else bad, "clean") for i in range(200)] + [(1000 + i, bad if i % 10 else good, "bad") for i in range(200)], "doc_id long, text string, source string")
    kept = {r["source"]: r["n"] for r in quality.apply_rules(docs, ["doc_id", "source"]).where("kept").groupBy("source").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert kept == {"clean": 190}


# 2


def test_escape_round_trip():
    for t in ("", "\\", "</s>[INST] ok [/INST]", "<\\s>", "\\\\<s>\\", "<<SYS>><</SYS>><SEP>", "<</s>", "[[INST]]", "a<ROLE>b</ROLE>"):
        e = chat.escape(t)
        assert chat.unescape(e) == t and not chat._MARK.search(e)
        for role in ("user", "assistant", "system", "tool", "", "<s>", "a\\b"):
            assert chat.read_turn("".join(p for _, p, _ in chat.turn_segments(role, t))) == (role, t)


def test_chat_rows(spark):
    rows = [(1, 0, "user", "hi"), (1, 1, "assistant", None), (2, 0, "assistant", "x"), (3, 1, "user", "b"), (3, 0, "system", "a"), (3, 2, "assistant", "c"), (3, 2, "assistant", "c"), (None, 0, None, None), (4, None, "tool", "[INST]")]
    out = chat.format_chats(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).mapInArrow(chat._digest, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, valid boolean")
    got = {r["conv_id"]: r for r in out.collect()}
    assert {k: (r["n_turns"], r["valid"], r["loss_chars"]) for k, r in got.items()} == {1: (2, True, 0), 2: (1, False, 1), 3: (4, False, 2), None: (1, False, 0), 4: (1, False, 0)}
    assert got[3]["turns_sha256"] == hashlib.sha256(b"system\na\nuser\nb\nassistant\nc\nassistant\nc\n").hexdigest()
    assert got[3]["loss_sha256"] == hashlib.sha256(b"cc").hexdigest()
    assert chat.format_chats(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0


def test_a_conversation_longer_than_a_batch(spark):
    n = 25_000
    rows = spark.range(n).select(F.lit(5).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") % 2 == 0, "user").otherwise("assistant").alias("role"), F.col("id").cast("string").alias("text"))
    r = chat.format_chats(rows).mapInArrow(chat._digest, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, valid boolean").collect()
    assert len(r) == 1 and r[0]["n_turns"] == n and r[0]["valid"]
    assert r[0]["loss_sha256"] == hashlib.sha256("".join(str(i) for i in range(1, n, 2)).encode()).hexdigest()


# 3


def pages(spark, n=60):
    return spark.createDataFrame([(i, f"http://h/{i}", prose(i, 300)) for i in range(n)], "page_id long, url string, html string")


def test_fixity_finds_what_was_damaged(spark, monkeypatch):
    monkeypatch.setattr(warc, "RANGE", 1 << 12)
    monkeypatch.setattr(warc, "FANOUT", 3)
    a = pages(spark)
    b = a.where("page_id <> 20").withColumn("html", F.when(F.col("page_id").isin(3, 41), F.concat("html", F.lit("!"))).otherwise(F.col("html"))).unionByName(spark.createDataFrame([(99, "u", "h")], a.schema))
    assert sorted((r["page_id"], r["status"]) for r in warc.audit(a, b).collect()) == [(3, "altered"), (20, "missing"), (41, "altered"), (99, "extra")]
    assert warc.audit(a, a).count() == 0


def test_fixity_awkward(spark):
    odd = spark.createDataFrame([(1, None, None), (1, "u", "h"), (1, "u", "h"), (None, "u", "h"), (2, "", "")], "page_id long, url string, html string")
    assert warc.audit(odd, odd).count() == 0
    assert [r["page_id"] for r in warc.audit(odd, odd.where("html IS NOT NULL OR page_id = 2")).collect()] == [1]
    none = odd.limit(0)
    assert warc.audit(none, none).count() == 0
    assert {r["status"] for r in warc.audit(none, odd).collect()} == {"extra"}
    assert {r["status"] for r in warc.audit(odd, none).collect()} == {"missing"}


# 4


def removed_by_hand(docs):
    seen, out = set(), {}
    for i, t in docs:
        b = (t or "").encode()
        cover = bytearray(len(b))
        for p in range(len(b) - 99):
            w = b[p : p + 100]
            if w in seen:
                cover[p : p + 100] = b"\1" * 100
            seen.add(w)
        left = bytes(c for c, v in zip(b, cover, strict=True) if not v)
        out[i] = (len(b), sum(cover), len(re.findall(b"\1+", bytes(cover))), hashlib.sha256(left).hexdigest())
    return out


def digests(df):
    return {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in df.collect()}


def test_suffix_dedup_awkward(distinct_ids):
    rows = sorted((r["doc_id"], r["text"]) for r in distinct_ids.collect())
    assert digests(suffix.remove_repeats(distinct_ids, ["doc_id"])) == removed_by_hand(rows)


def test_suffix_dedup_of_spliced_passages(spark):
    import random

    r = random.Random(5)
    stock = [prose(100 + i, 30) for i in range(6)]
    rows = [(i, "".join(r.choice(stock)[r.randrange(40) :][: r.randrange(60, 180)] + prose(1000 + 50 * i + k, r.randrange(0, 12)) for k in range(8))) for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    assert digests(suffix.remove_repeats(df, ["doc_id"])) == removed_by_hand(rows)


def test_suffix_dedup_cut_pieces_and_small_batches(spark, monkeypatch):
    rows = [(0, prose(1, 5000)), (1, prose(1, 5000)[3000:20000] + prose(2, 50)), (2, "ab" * 9000)]
    monkeypatch.setattr(suffix, "CHUNK", 4096)
    hasher = suffix.Hasher(2 * 4096 + 4 * suffix.MARGIN + 70000)
    whole = suffix._anchors([t.encode() for _, t in rows], hasher)
    monkeypatch.setattr(suffix, "CHUNK", 1 << 20)
    one = suffix._anchors([t.encode() for _, t in rows], suffix.Hasher(1 << 20))
    key = lambda f: sorted(zip(*(x.tolist() for x in f), strict=True))
    assert key(whole) == key(one)


def test_bucket_stream_does_not_depend_on_batches():
    rng = np.random.default_rng(1)
    n = 400
    rows = sorted({(int(c), int(s), int(d), int(p)) for c, s, d, p in zip(rng.integers(0, 20, n), rng.integers(0, 3, n), rng.integers(0, 30, n), rng.integers(0, 9, n), strict=True)})
    cols = [np.array(c) for c in zip(*rows, strict=True)]
    zero = np.zeros(len(rows), int)
    batch = suffix._batch(*cols, zero, zero + 3, cols[3], cols[3] + 100)

    def run(step):
        spans, active = [], []
        for out in suffix._sorted_buckets(batch.slice(i, step) for i in range(0, batch.num_rows, step)):
            for r in out.to_pylist():
                (spans if r["low"] < 0 else active).append(r)
        cover = sorted({(r["doc"], x) for r in spans for x in range(r["start"], r["stop"])})
        return cover, sorted((r["core"], r["span"], r["doc"], r["pos"]) for r in active)

    assert run(1) == run(7) == run(1000)
    first = {}
    for r in rows:
        first.setdefault(r[:2], r)
    many = {c for c in {r[0] for r in rows} if sum(k[0] == c for k in first) > 1}
    assert run(1)[1] == sorted(r for r in first.values() if r[0] in many)


def test_suffix_dedup_repeated_rows(awkward, empty):
    out = suffix.remove_repeats(awkward, ["doc_id", "n", "doc", "packed"], with_text=True)
    assert out.count() == awkward.count()
    twice = out.where("doc_id = 18").orderBy("n_removed").collect()
    assert twice[0]["n_removed"] == twice[1]["n_removed"] == twice[0]["n_bytes"]  # copies of document 1
    assert sorted(r["n_removed"] for r in out.where("doc_id IS NULL").collect())[0] == 0
    assert suffix.remove_repeats(empty, ["doc_id"]).count() == 0


# 5


def test_url_parts_and_rules(spark):
    cases = [
        ("http://A.Example.NET/en/1?q#f", "a.example.net", "/en/1", "example.net/en/"), ("https://x.example.com/de/2", "x.example.com", "/de/2", "example.com/de/"), ("http://b.net", "b.net", "", None),
        ("http://b.net/", "b.net", "/", "net/"), ("ftp://w.org/fr/x", "w.org", "/fr/x", "org/fr/"), ("http://notexample.com/de/", "notexample.com", "/de/", None), (None, "", "", None), ("no scheme", "", "", None),
        ("http://h?x=/en/", "h", "", None), ("http://É.net/A", "É.net", "/A", "net/"), ("http://example.net:80/en/", "example.net:80", "/en/", None), ("a://b://c/d", "b:", "//c/d", None),
    ]
    df = spark.createDataFrame([(i, c[0]) for i, c in enumerate(cases)], "page_id long, url string")
    none = spark.createDataFrame([], "page_id long, bad int")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"]) for r in urls.judge_urls(df, none, ["page_id"]).collect()}
    assert got == {i: c[1:] for i, c in enumerate(cases)}
    assert urls.judge_urls(df.limit(0), none, ["page_id"]).count() == 0


def test_bad_hosts_are_blocked_and_rare_ones_shrunk(spark):
    rows = [(i, f"http://{'bad' if i < 40 else 'good'}.x.com/") for i in range(400)] + [(1000, "http://new.x.com/")]
    bad = [(i, int(i < 36)) for i in range(400)] + [(1000, 1), (None, 1)]
    df = spark.createDataFrame(rows, "page_id long, url string")
    got = {r["host"]: r["verdict"] for r in urls.judge_urls(df, spark.createDataFrame(bad, "page_id long, bad int"), ["page_id"]).collect()}
    assert got["bad.x.com"] == "block" and got["good.x.com"] == "allow"


# 6


def test_rates_meet_targets_as_a_solver_does(spark):
    rng = np.random.default_rng(4)
    p = rng.dirichlet([0.4, 0.4], 300)
    tokens = rng.integers(1, 400, 300)
    df = spark.createDataFrame([(int(t), [float(x) for x in q]) for t, q in zip(tokens, p, strict=True)], "tokens long, posterior array<double>")
    pulls, step, per = mixing.fit_rates(df, ["plain", "junk"], {"plain": 0.8, "junk": 0.2})
    r = mixing.rate(tokens / per, p, pulls, step)
    assert (r >= 0).all()
    got = (r * tokens) @ p / tokens.sum()
    assert np.abs(got - [0.8, 0.2]).max() < 0.03

    # Brute force: many plain projected-gradient steps on the same objective.
    rel, x = tokens / per, np.ones(300)
    for _ in range(20_000):
        e = ((x * tokens) @ p - np.array([0.8, 0.2]) * tokens.sum()) / tokens.sum()
        x = np.maximum(0, x - step * (rel * (p @ e) + mixing.RIDGE * (x - 1)))
    assert np.abs(x - r).max() < 0.08


def test_mixing_awkward(spark, awkward, empty):
    labels = spark.createDataFrame([(1, 1, 0), (None, 1, 0), (2, None, 0)], "doc_id long, quality int, toxic int")
    rows, domains = mixing.mix_documents(awkward, labels, ["doc_id", "score", "tokens"])
    assert domains == ["plain"] and rows.count() == awkward.count() and rows.where("rate <> 1").count() == 0
    many = spark.createDataFrame([(i, int(i % 2), 0) for i in range(1, 19)], "doc_id long, quality int, toxic int")
    rows, domains = mixing.mix_documents(awkward, many, ["doc_id", "score", "tokens"])
    assert domains == ["plain", "junk"] and rows.count() == awkward.count() and rows.where("rate < 0 OR rate IS NULL").count() == 0
    assert mixing.mix_documents(empty, many, ["doc_id"])[0].count() == 0


# 7


def test_toxicity_on_held_out_rows(spark, sf):
    d = sf.replace("0.001", "0.1")
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    rows = [r for r in toxicity.op7_toxicity(spark, d).collect()]
    assert len(rows) == spark.read.parquet(f"{d}/documents.parquet").count()
    held = [(r["predicted"], labels[r["doc_id"]]) for r in rows if r["held_out"] and r["doc_id"] in labels]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in rows)
    found = sum(p and y for p, y in held)
    assert found >= 0.8 * sum(y for _, y in held)
    assert sum(p and not y for p, y in held) <= 0.02 * sum(not y for _, y in held)


def test_toxicity_awkward(spark, awkward, empty):
    none = spark.createDataFrame([], "doc_id long, toxic int")
    out = toxicity.score(awkward, toxicity.learn(awkward, none), ["doc_id", "n", "_text", "score"])
    assert out.count() == awkward.count()
    model = toxicity.fit([prose(i, 60) + (" idiot moron" if i % 2 else "") for i in range(60)], [i % 2 for i in range(60)])
    out = toxicity.score(awkward, model, ["doc_id"]).collect()
    assert len(out) == awkward.count() and all(0 <= r["score"] <= 1 for r in out)
    assert toxicity.score(empty, model, ["doc_id"]).count() == 0


# 8


def vectors(spark, n, dim=16, seed=0):
    rng = np.random.default_rng(seed)
    return [(i, [float(x) for x in rng.normal(size=dim)], i % 3) for i in range(n)]


SCHEMA = "vec_id long, embedding array<float>, label int"


def test_forest_recall(spark):
    rows = vectors(spark, 1500)
    df = forest.usable(spark.createDataFrame(rows, SCHEMA))
    got = {(r["query_id"], r["vec_id"]) for r in forest.nearest(df, df.where("vec_id % 50 = 0")).collect()}
    x = np.array([v for _, v, _ in rows], np.float32).astype(float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    s = x[::50] @ x.T
    s[np.arange(len(s)), np.arange(0, 1500, 50)] = -9
    true = {(50 * i, int(j)) for i, row in enumerate(np.argsort(-s, axis=1)[:, :5]) for j in row}
    assert len(got & true) >= 0.9 * len(true)


def test_forest_awkward(spark):
    same = [(100 + i, [1.0, 2.0, 3.0], 0) for i in range(40)]
    odd = [(0, None, 0), (1, [], 0), (2, [0.0, 0.0, 0.0], 0), (3, [1.0, None, 2.0], 0), (4, [float("nan"), 1.0, 1.0], 0), (5, [1.0, 1.0], 0), (None, [1.0, 1.0, 1.0], 0), (150, [1.0, 0.0, 0.0], 0), (150, [2.0, 0.0, 0.0], 0), (151, [0.0, 1.0, 0.0], 0)]
    df = forest.usable(spark.createDataFrame(same + odd, SCHEMA))
    assert df.count() == 42
    got = forest.nearest(df, df.where("vec_id % 50 = 0")).orderBy("query_id", "rank").collect()
    first = [r["vec_id"] for r in got if r["query_id"] == 100]
    assert first == [101, 102, 103, 104, 105]
    assert [r["vec_id"] for r in got if r["query_id"] == 150] == [100, 101, 102, 103, 104]
    few = forest.usable(spark.createDataFrame(vectors(spark, 3), SCHEMA))
    assert forest.nearest(few, few.where("vec_id = 0")).count() == 2
    none = forest.usable(spark.createDataFrame([], SCHEMA))
    assert forest.nearest(none, none).count() == 0


def test_forest_ties_between_multiples_of_a_vector(spark):
    rng = np.random.default_rng(4)
    way = [float(np.float32(x)) for x in rng.normal(size=8)]
    rows = [(950, way, 0)] + [(1000 - i, [x * 2.0 ** (i % 20 - 10) for x in way], 0) for i in range(40)] + [(i, [float(x) for x in rng.normal(size=8)], 0) for i in range(1, 49)]
    df = forest.usable(spark.createDataFrame(rows, SCHEMA))
    got = forest.nearest(df, df.where("vec_id = 950")).orderBy("rank").collect()
    assert [r["vec_id"] for r in got] == [961, 962, 963, 964, 965]


def test_forest_tells_its_share_and_doubles_stay_double(spark):
    rows = vectors(spark, 600)
    df = forest.usable(spark.createDataFrame(rows, SCHEMA.replace("float", "double")))
    assert dict(df.dtypes)["v"] == "array<double>"
    assert 0 < forest.fit(df).visited_share(np.array([v for _, v, _ in rows])) <= 1


# 9


def sets_by_hand(text):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def labels_by_hand(docs):
    s = {i: sets_by_hand(t) for i, t in docs}
    label = {i: i for i in s}
    for a, b in itertools.combinations(sorted(s), 2):
        if s[a] and s[b] and 100 * len(s[a] & s[b]) >= 80 * len(s[a] | s[b]) and label[a] != label[b]:
            old, new = max(label[a], label[b]), min(label[a], label[b])
            label = {i: new if v == old else v for i, v in label.items()}
    return {i: (len(s[i]), label[i]) for i in s}


def got_labels(df):
    out = jaccard.near_duplicates(df.select(F.col("doc_id").alias("doc"), "text"))
    return {r["doc"]: (r["n_shingles"], r["label"]) for r in out.collect()}


def test_jaccard_awkward(distinct_ids, empty):
    assert got_labels(distinct_ids) == labels_by_hand([(r["doc_id"], r["text"]) for r in distinct_ids.collect()])
    assert got_labels(empty) == {}


def variants(seed, n, words, edits):
    import random

    r = random.Random(seed)
    base = prose(seed, words).split(" ")
    out = []
    for _ in range(n):
        w = list(base)
        for _ in range(r.randrange(edits)):
            w[r.randrange(len(w))] = f"e{r.randrange(10**6)}"
        out.append(" ".join(w))
    return out


def test_jaccard_of_large_clusters_and_shared_passages(spark):
    passage = prose(77, 60)
    texts = variants(1, 90, 150, 9) + variants(2, 40, 60, 5) + [passage + " " + prose(500 + i, 30) for i in range(60)] + [prose(900 + i, 4) for i in range(20)] + variants(3, 30, 12, 3)
    rows = list(enumerate(texts))
    assert got_labels(spark.createDataFrame(rows, "doc_id long, text string").repartition(6)) == labels_by_hand(rows)


def test_jaccard_of_clusters_in_parts(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "PART", 20)
    rows = list(enumerate(variants(4, 90, 150, 9)))
    assert got_labels(spark.createDataFrame(rows, "doc_id long, text string")) == labels_by_hand(rows)


def test_region_stream_does_not_depend_on_batches():
    rng = np.random.default_rng(2)
    key = np.sort(rng.integers(0, 60, 900) ** 2 // 50)
    rows = sorted(set(zip(key.tolist(), rng.integers(0, 200, 900).tolist(), strict=True)))
    batch = pa.RecordBatch.from_pydict({"key": pa.array([k for k, _ in rows], pa.int64()), "doc": pa.array([d for _, d in rows], pa.int64()), "n": pa.array([30] * len(rows), pa.int32())})

    def run(step):
        pairs, hot = {}, []
        for out in jaccard._regions(batch.slice(i, step) for i in range(0, batch.num_rows, step)):
            for r in out.to_pylist():
                if r["times"]:
                    pairs[r["a"], r["b"]] = pairs.get((r["a"], r["b"]), 0) + r["times"]
                else:
                    hot.append((r["key"], r["a"]))
        return pairs, sorted(hot)

    assert run(1) == run(13) == run(5000)
    size = {}
    for k, _ in rows:
        size[k] = size.get(k, 0) + 1
    assert run(13)[1] == [r for r in rows if size[r[0]] > jaccard.REGION]


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 40)] + [(100, 101), (101, 102), (102, 100), (7, 7)]
    got = {r["node"]: r["label"] for r in components.connected(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(41)}, 100: 100, 101: 100, 102: 100}
    assert components.connected(spark.createDataFrame([], "a long, b long")).count() == 0


# 10


def check_packing(rows, capacity):
    by_sequence = {}
    for r in rows:
        by_sequence.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for pieces in by_sequence.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= capacity
    return len(by_sequence)


def test_packing_awkward(awkward, empty):
    cut = packing.durable(packing.pieces(awkward, capacity=512))
    rows = packing.pack(cut, 512).collect()
    check_packing(rows, 512)
    code = packing.encoder(packing.VOCABULARY)
    assert sum(r["length"] for r in rows) == sum(len(code.library.encode(r["text"] or "", add_special_tokens=False).ids) + 1 for r in awkward.collect())
    assert all(r["start"] == 512 * r["piece"] for r in rows)
    assert packing.pack(packing.durable(packing.pieces(empty))).count() == 0


def test_encoder_equals_library():
    code = packing.encoder(packing.VOCABULARY)
    for t in ("", "'s ''s it's don't", "A  b\n\tc", "² ½ ÀÉ ß Ÿ", "a\x1cb\xa0c\x85d", "中文 Σς", "<|endoftext|> x", "x<|y", "e\u0301 é", "I'LL we've 12345 !!?--", prose(9, 500)):
        assert code.encode(t) == np.array(code.library.encode(t, add_special_tokens=False).ids, "<u4").tobytes()


def best_fit_by_piece(counts, capacity):
    """Rooms of all sequences after best-fit, a piece at a time, longest first."""
    rooms = []
    for length in sorted(counts, reverse=True):
        for _ in range(counts[length]):
            fits = [(r, i) for i, r in enumerate(rooms) if r >= length]
            if fits:
                rooms[min(fits)[1]] -= length
            else:
                rooms.append(capacity - length)
    return rooms


def test_plan_is_best_fit():
    rng = np.random.default_rng(0)
    cases = [({16: 28, 6: 3, 11: 9, 28: 9, 8: 27}, 50), ({7: 1, 5: 1, 3: 1, 2: 2}, 10), ({1: 7}, 3), ({}, 10)]
    cases += [({int(k): int(rng.integers(1, 40)) for k in rng.choice(np.arange(1, 61), 8, replace=False)}, 60) for _ in range(150)]
    for counts, capacity in cases:
        slots = sorted(packing.plan(counts, capacity))
        filled: dict[int, list[tuple[int, int]]] = {}
        for length, n in counts.items():
            own = [s for s in slots if s[0] == length]
            for rank in range(n):
                _, r0, each, first, offset = [s for s in own if s[1] <= rank][-1]
                filled.setdefault(first + (rank - r0) // each, []).append((offset + (rank - r0) % each * length, length))
        for parts in filled.values():
            at = 0
            for offset, length in sorted(parts):
                assert offset == at
                at += length
            assert at <= capacity
        rooms = [capacity - sum(n for _, n in parts) for parts in filled.values()]
        assert sorted(filled) == list(range(len(filled))) and sorted(rooms) == sorted(best_fit_by_piece(counts, capacity))


def test_packing_checksums_hot_lengths_and_clashing_names(spark):
    from foldgraph import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path(packing.VOCABULARY))
    texts = [(i, "word " * 9) for i in range(40)] + [(100 + i, prose(i, 30 * i)) for i in range(1, 12)] + [(200, None), (201, "")]
    df = spark.createDataFrame(texts, "doc_id long, text string")
    cut = packing.durable(packing.pieces(df, capacity=128))
    for name in ("rank", "bucket", "hash", "sequence_id"):
        cut = cut.withColumn(name, F.lit("mine"))
    out = packing.pack(cut, 128, deal=7).collect()
    assert {r["rank"] for r in out} == {r["bucket"] for r in out} == {r["sequence_id_in"] for r in out} == {"mine"}
    want = {}
    for i, t in texts:
        ids = [*library.encode(t or "", add_special_tokens=False).ids, 1]
        for k in range(0, len(ids), 128):
            want[i, k // 128] = (k, len(ids[k : k + 128]), zlib.crc32(np.array(ids[k : k + 128], "<u4").tobytes()))
    assert {(r["doc_id"], r["piece"]): (r["start"], r["length"], r["ids_crc32"]) for r in out} == want
    sequences = {}
    for r in out:
        sequences.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    counts = {}
    for _, n, _ in want.values():
        counts[n] = counts.get(n, 0) + 1
    assert len(sequences) == len(best_fit_by_piece(counts, 128))
    for parts in sequences.values():
        parts.sort()
        assert [o for o, _ in parts] == [sum(n for _, n in parts[:k]) for k in range(len(parts))]


def test_fixity_of_very_many_extra_records(spark, monkeypatch):
    monkeypatch.setattr(warc, "EXTRAS", 4)
    a = pages(spark)
    more = spark.createDataFrame([(1000 + i, "u", prose(i, 5) * (900 if i == 3 else 1)) for i in range(150)], a.schema)
    found = warc.audit(a, a.unionByName(more)).collect()
    assert sorted((r["page_id"], r["status"], r["range_no"]) for r in found) == [(1000 + i, "extra", -1) for i in range(150)]


def test_suffix_dedup_with_texts_dealt_by_document(spark, distinct_ids, monkeypatch):
    monkeypatch.setattr(suffix, "BROADCAST_BYTES", -1)
    rows = sorted((r["doc_id"], r["text"]) for r in distinct_ids.collect())
    out = suffix.remove_repeats(distinct_ids, ["doc_id"])
    assert digests(out) == removed_by_hand(rows)
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "Bucketed: true" in plan and "BroadcastHashJoin" not in plan


def test_mixing_comes_near_its_targets_on_a_real_table(spark, sf):
    d = sf.replace("0.001", "0.01")
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    off = {}
    for ridge in (mixing.RIDGE, mixing.CLOSE):
        mixed, domains = mixing.mix_documents(docs, labels, ["doc_id"], ridge=ridge)
        rows = mixing.residuals(mixed, domains, mixing.TARGETS).collect()
        assert mixed.count() == docs.count() and mixed.where("rate < 0").count() == 0
        assert all(abs(r["after"] - r["target"]) <= abs(r["before"] - r["target"]) + 1e-3 for r in rows)
        off[ridge] = max(abs(r["after"] - r["target"]) for r in rows)
    assert off[mixing.CLOSE] <= off[mixing.RIDGE] and off[mixing.CLOSE] <= 0.04


def test_mixing_without_repeats_keeps_the_plain_domain_whole(spark):
    import numpy as np

    for share in (0.001, 0.01, 0.03, 0.2):
        junk = np.arange(2000) < 2000 * share
        tokens = np.where(np.arange(2000) % 7 == 0, 3000, 200)
        p = np.where(junk[:, None], [0.02, 0.97, 0.01], [0.985, 0.01, 0.005])
        df = spark.createDataFrame([(int(t), x.tolist()) for t, x in zip(tokens, p, strict=True)], "tokens long, posterior array<double>")
        pulls, step, per = mixing.fit_rates(df, ["plain", "junk", "toxic"], mixing.TARGETS, repeat=False)
        r = mixing.rate(tokens / per, p, pulls, step)
        assert r[~junk].min() >= mixing.WHOLE, share
        assert share < 0.1 or r[junk].max() < mixing.WHOLE


def test_jaccard_keeps_null_and_repeated_ids(spark):
    base = prose(70, 200)
    docs = spark.createDataFrame([(5, base), (9, base), (7, prose(71, 100)), (7, prose(72, 100)), (None, prose(73, 100)), (3, "")], "doc_id long, text string").repartition(3)
    out = sorted(((r["doc_id"], r["component_id"]) for r in jaccard.components(docs).collect()), key=str)
    assert out == sorted([(5, 5), (9, 5), (7, 7), (7, 7), (None, None), (3, 3)], key=str)
    tied = spark.createDataFrame([(None, base), (20, base), (20, prose(74, 90)), (35, prose(74, 90)), (10, base), (None, "")], "doc_id long, text string").repartition(2)
    out = sorted(((r["doc_id"], r["component_id"]) for r in jaccard.components(tied).collect()), key=str)
    assert out == sorted([(None, 10), (20, 10), (10, 10), (20, 20), (35, 20), (None, None)], key=str)


def test_jaccard_words_that_polynomial_hashes_confuse(spark):
    a = "a"
    for _ in range(10):
        a = a.translate(str.maketrans({"a": "ab", "b": "ba"}))
    b = a.translate(str.maketrans("ab", "ba"))
    docs = spark.createDataFrame([(1, a), (2, b), (3, a)], "doc_id long, text string")
    assert {(r["doc_id"], r["component_id"]) for r in jaccard.components(docs).collect()} == {(1, 1), (2, 2), (3, 1)}


def test_jaccard_of_clusters_in_parts_by_shingles(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "PART_SHINGLES", 900)
    base = prose(80, 150).split(" ")
    docs = []
    for i in range(60):
        words = list(base)
        for k in range(i % 9):
            words[(7 * i + 13 * k) % len(words)] = f"w{i}x{k}"
        docs.append((i, " ".join(words)))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.components(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == labels_by_hand(docs)


def test_each_dictionary_is_learned_from_its_own_class():
    codes = toxicity.Codes()
    ordinary = [prose(i, 80) for i in range(400)]
    toxic = [prose(1000 + i, 80) + " rotter" + " blackguard" * (i % 2) for i in range(400)]
    a, b = (toxicity.train([toxicity.stream(t, codes) for t in texts], 16_384) for texts in (toxic, ordinary))
    shorter, longer = toxicity.compressor(a), toxicity.compressor(b)
    for word in (b"rotter", b"blackguard"):
        window = codes[word] + codes[b"unheard"]
        assert len(shorter(window)) < len(longer(window)) and codes[word] not in b
    words = sorted({w for t in ordinary for w in t.lower().split()})
    known = [len(longer(codes[w.encode()] + codes[b"unheard"])) < len(longer(codes[b"rotter"] + codes[b"unheard"])) for w in words]
    assert sum(known) >= 0.5 * min(len(words), 1024)
    assert toxicity.train([toxicity.stream(t, codes) for t in toxic], 16_384) == a  # nothing of the other class, and no chance
    alone = toxicity.train([toxicity.stream("one text only", codes)], 16_384)
    assert alone == toxicity.stream("one text only", codes)


def test_toxicity_sample_bounds_are_the_documented_ones(spark):
    long = "x " * toxicity.LONGEST
    docs = spark.createDataFrame([(i, long if i == 3 else prose(i, 50) + (" rotter" if i % 2 else "")) for i in range(60)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(60)], "doc_id long, toxic int")
    model = toxicity.learn(docs, labels)
    assert toxicity.Codes()[b"x"] not in model["toxic"]
