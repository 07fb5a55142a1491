"""Operators on the corpus as a whole, against SQL or brute force."""

import collections
import hashlib
import json
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from prefrank.llm import cuckoo, decontaminate, fingerprints, line_dedup, near_dedup, packing, substrings, suffix_sort

SF = "/root/testdata/sf0.01"


def same(df, columns, want):
    assert sorted(map(str, (tuple(r[c] for c in columns) for r in df.select(columns).collect()))) == sorted(map(str, want))


# packing


def test_ids_are_those_of_the_json_file():
    from prefrank import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    path = _tokenizer_assets.path(packing.VOCABULARY)
    rng = random.Random(4)
    texts = ["", " a", "don't  stop\n\n  now\t", "<|endoftext|> x", "x" * 3000, "ﬁ½ ①②    𝔘𝔫𝔦 🙂🙂 中文字", "a\r\nb\x00c"]
    texts += ["".join(chr(rng.choice([rng.randrange(32, 127), rng.randrange(160, 1500), rng.randrange(0x4E00, 0x4F00), 10, 32, 0x1F600 + rng.randrange(50)])) for _ in range(200)) for _ in range(100)]
    for text, own in zip(texts, t.encode_batch(texts, add_special_tokens=False)):
        assert packing.encode(text, path).tolist() == [*own.ids, 0]


def test_pieces_hold_the_ids_of_the_json_file_as_loaded(spark):
    import zlib

    from prefrank import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert t.encode("x <|endoftext|> y", add_special_tokens=False).ids == [87, 220, 50256, 331]
    texts = ["x <|endoftext|> y", "<|endoftext|>", "<|endoftext|><|endoftext|> a", "a <|endoftext|>\n\n  b", "a<|endoftext|>'s", "<|endoftext <|endoftext|>|> |>", "<|ENDOFTEXT|> x", "plain é 中 🙂", "w <|endoftext|> " * 40]
    pieces = packing.tokenised_pieces(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), capacity=16)
    want = []
    for doc_id, text in enumerate(texts):
        ids = np.array([*t.encode(text, add_special_tokens=False).ids, 0], "<u4")
        want += [(doc_id, k, at, n, zlib.crc32(ids[at : at + n].tobytes())) for k, (at, n) in enumerate(packing.cut(len(ids), 16))]
    same(pieces, ["doc_id", "piece", "start", "length", "ids_crc32"], want)


def test_two_fit_replaces_the_smallest():
    stock = np.zeros(11, np.int64)
    stock[[7, 2]] = 1
    stock[1] = 0
    assert packing.fill(stock, 10) == [7, 2]
    # 6 + 3 leaves 1; 2 + 2 in place of 3 leaves none
    stock = np.zeros(11, np.int64)
    stock[[6, 3]] = 1
    stock[2] = 2
    assert packing.fill(stock, 10) == [6, 2, 2]


def test_plan_uses_each_piece_once():
    rng = random.Random(1)
    histogram = {rng.randrange(1, 65): rng.randrange(1, 200) for _ in range(40)}
    plan = packing.plan_bins(histogram, 64)
    used = collections.Counter()
    for times, lengths in plan:
        assert sum(lengths) <= 64
        for n in lengths:
            used[n] += times
    assert used == histogram
    room: list[int] = []  # first fit, longest first
    for n in sorted((n for n, c in histogram.items() for _ in range(c)), reverse=True):
        k = next((k for k, r in enumerate(room) if r >= n), None)
        if k is None:
            room.append(64 - n)
        else:
            room[k] -= n
    assert sum(t for t, _ in plan) <= 1.01 * len(room) + 1


def test_packing_edges(awkward, nothing):
    rows = packing.pack(awkward, capacity=64).collect()
    at = collections.defaultdict(list)
    for r in rows:
        at[r["sequence_id"]].append((r["offset"], r["length"]))
    for own in at.values():
        end = 0
        for offset, length in sorted(own):
            assert offset == end
            end += length
        assert end <= 64
    pieces = collections.Counter((r["doc_id"], r["piece"]) for r in rows)
    assert pieces[4, 0] == 2 and pieces[1, 0] == 1
    long = sorted((r["start"], r["length"]) for r in rows if r["doc_id"] == 5)
    assert all(n == 64 for _, n in long[1:]) and [s for s, _ in long[1:]] == [long[0][1] + 64 * k for k in range(len(long) - 1)]
    assert packing.pack(nothing).count() == 0


# lines


def test_cuckoo_filter_never_misses_and_forgets_what_is_deleted():
    rng = np.random.default_rng(0)
    keys = rng.integers(0, 2**63, 20_000).astype(np.uint64)
    made = cuckoo.CuckooFilter(21_000)
    made.insert(keys)
    made = cuckoo.CuckooFilter.from_bytes(made.to_bytes())
    assert made.contains(keys).all()
    assert made.contains(rng.integers(0, 2**63, 20_000).astype(np.uint64)).mean() < 0.01
    made.delete(keys[:10_000])
    assert made.contains(keys[10_000:]).all() and made.contains(keys[:10_000]).mean() < 0.01
    tiny = cuckoo.CuckooFilter(4)
    tiny.insert(keys[:200])  # far beyond its room: the stash keeps the rest
    assert tiny.contains(keys[:200]).all()


def test_lines_equal_their_sql(spark, sql, awkward, nothing):
    columns, want = sql(line_dedup.OP3_SQL, documents=SF)
    same(line_dedup.op3_line_dedup(spark, SF), columns, want)
    once = awkward.dropDuplicates(["doc_id"])
    left = line_dedup.dedup_lines(once)
    got = left.select("doc_id", F.col("__n_lines").alias("n_lines"), F.col("__n_dropped").alias("n_dropped"), F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))
    columns, want = sql(line_dedup.OP3_SQL, documents=once.select("doc_id", "text").toArrow())
    same(got, columns, want)
    assert line_dedup.rewritten(awkward).columns == awkward.columns and line_dedup.rewritten(awkward).count() == awkward.count()
    assert line_dedup.dedup_lines(nothing).count() == 0


def test_line_index_is_reversible(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    first, second = docs.where("doc_id % 2 = 1"), docs.where("doc_id % 2 = 0")
    one = line_dedup.LineIndex.empty(spark, 4).insert(first)
    both = one.insert(second)
    whole = line_dedup.LineIndex.empty(spark, 4).insert(docs)
    table = lambda x: sorted((bytes(r["digest"]), r["n_docs"], r["owner"]) for r in x.counts.collect())
    assert table(both) == table(whole)
    back = both.delete(second)
    assert table(back) == table(one)
    blobs = {r["shard"]: cuckoo.CuckooFilter.from_bytes(r["blob"]) for r in back.filters.collect()}
    for r in back.counts.collect():
        assert blobs[r["shard"]].contains(np.frombuffer(bytes(r["digest"])[:8], np.uint64)).all()
    assert sum(b.used for b in blobs.values()) == back.counts.count()
    with pytest.raises(ValueError):
        one.insert(first)


def test_line_filters_decide_what_meets_the_exact_table(spark, monkeypatch):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    first, second = docs.where("doc_id % 2 = 1"), docs.where("doc_id % 2 = 0")
    one = line_dedup.LineIndex.empty(spark).insert(first)
    table = lambda x: sorted((bytes(r["digest"]), r["n_docs"], r["owner"]) for r in x.counts.collect())
    whole = table(one.insert(second))
    blind = line_dedup.replace(one, filters=one.filters.where("shard < 0"))
    assert len(table(blind.insert(second))) > len(whole)  # without filters, known keys count as new
    monkeypatch.setattr(line_dedup, "SHARD_KEYS", 50)  # shards are dealt anew as keys come in
    small = line_dedup.LineIndex.empty(spark).insert(docs.where("doc_id % 16 = 1"))
    grown = small.insert(docs.where("doc_id % 16 != 1"))
    assert grown.shards > small.shards and table(grown) == whole


def test_lines_without_an_id(spark):
    rows = [(None, "a line of its own\nshared by many"), (7, "shared by many"), (None, "shared by many")]
    left = line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted((r["doc_id"] or 0, r["text"]) for r in left.collect()) == [(0, ""), (0, "a line of its own"), (7, "shared by many")]


# near copies


def brute_components(rows, percent=85):
    sets = {}
    for doc_id, text in rows:
        w = (text or "").encode().lower().split()
        sets[doc_id] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) > 4 else {tuple(w)} if w else set()
    parent = {d: d for d in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            if sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                    x, y = sorted((find(a), find(b)))
                    parent[y] = x
    return [(d, len(sets[d]), find(d), find(d) == d) for d in ids]


NEAR = ["doc_id", "n_shingles", "component_id", "kept"]


def edited(rng, words, share):
    out = list(words)
    for _ in range(max(1, int(share * len(out)))):
        k = rng.randrange(len(out))
        kind = rng.random()
        if kind < 0.4:
            out[k] = f"new{rng.randrange(10**6)}"
        elif kind < 0.7:
            del out[k]
        else:
            out.insert(k, f"add{rng.randrange(10**6)}")
    return out


def test_near_copies_equal_brute_force(spark, awkward, nothing):
    rng = random.Random(8)
    rows = []
    for base in range(6):
        words = [f"w{rng.randrange(4000)}" for _ in range(rng.choice([12, 60, 200]))]
        rows += [" ".join(edited(rng, words, rng.choice([0.005, 0.01, 0.02, 0.04]))) for _ in range(25)] + [" ".join(words)] * 3
        rows += [" ".join(words[: int(len(words) * s)]) for s in (0.95, 0.9, 0.85, 0.8, 0.7)]
    rng.shuffle(rows)
    rows = list(enumerate(rows))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    same(near_dedup.near_components(docs), NEAR, brute_components(rows))
    # few tables and rounds lose no connection that the tables show
    same(near_dedup.near_components(docs, star_rounds=0), NEAR, brute_components(rows))
    once = awkward.dropDuplicates(["doc_id"])
    same(near_dedup.near_components(once), NEAR, brute_components([(r["doc_id"], r["text"]) for r in once.collect()]))
    assert near_dedup.near_components(awkward).count() == awkward.count()
    assert near_dedup.near_components(nothing).count() == 0


def test_near_copies_equal_their_sql(spark, sql):
    columns, want = sql(near_dedup.OP4_SQL, documents="/root/testdata/sf0.001")
    same(near_dedup.op4_minhash_near_dedup(spark, "/root/testdata/sf0.001"), columns, want)


# substrings


def brute_repeats(rows, depth):
    count = collections.Counter()
    raws = [(d, (t or "").encode()) for d, t in rows]
    for _, raw in raws:
        count.update(raw[k : k + depth] for k in range(len(raw) - depth + 1))
    out = []
    for d, raw in raws:
        gone = np.zeros(len(raw), bool)
        for k in range(len(raw) - depth + 1):
            if count[raw[k : k + depth]] > 1:
                gone[k : k + depth] = True
        spans = int((np.diff(np.r_[0, gone.astype(int)]) == 1).sum())
        kept = bytes(x for x, g in zip(raw, gone) if not g)
        out.append((d, len(raw), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest()))
    return out


REPEATS = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]


@pytest.mark.parametrize("group_rows", [1, 5, 20_000])
def test_repeats_equal_brute_force(spark, group_rows):
    rng = random.Random(3)
    passages = ["".join(rng.choice("abcd é") for _ in range(n)) for n in (39, 40, 41, 90, 200)]
    rows = []
    for d in range(60):
        text = "".join(rng.choice("abcdefgh \n") for _ in range(rng.randrange(0, 200)))
        for p in rng.sample(passages, rng.randrange(0, 3)):
            k = rng.randrange(len(text) + 1)
            text = text[:k] + p + text[k:]
        rows.append((d, text))
    rows += [(100, None), (101, ""), (102, "z" * 500), (103, rows[3][1]), (104, rows[3][1] + "tail")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    same(substrings.remove_repeats(docs, 40, 12, group_rows), REPEATS, brute_repeats(rows, 40))


def test_repeats_in_awkward_rows(awkward, nothing):
    rows = [(r["doc_id"], r["text"]) for r in awkward.collect() if r["doc_id"] not in (5, 6)]
    same(substrings.remove_repeats(awkward.where("doc_id not in (5, 6)")), REPEATS, brute_repeats(rows, 400))
    long = {r["doc_id"]: r["n_removed"] for r in substrings.remove_repeats(awkward).collect()}
    assert long[5] == long[6] > 100_000
    assert substrings.remove_repeats(nothing).count() == 0


def test_stretches_cover_all_windows_across_chunks(monkeypatch):
    monkeypatch.setattr(substrings, "CHUNK", 1000)
    raw = bytes(random.Random(5).choice(b"abcde") for _ in range(5321))
    hashes, firsts = substrings.stretches(raw, 400, 100)
    assert firsts[0] == 0 and (np.diff(firsts) > 0).all() and firsts[-1] <= len(raw) - 400 and len(hashes) == len(firsts)
    moved, at = substrings.stretches(b"zz" + raw[:700], 400, 100)
    own = dict(zip(firsts.tolist(), hashes.tolist()))
    shared = [h for f, h in zip(at.tolist(), moved.tolist()) if f - 2 in own and own[f - 2] == h]
    assert shared


def test_suffix_order_is_that_of_the_bytes():
    rng = np.random.default_rng(1)
    for _ in range(10):
        data, group = rng.integers(97, 99, 300).astype(np.uint8), rng.integers(0, 2, 280)
        order = suffix_sort.SuffixSorter(data, 12).sort(np.arange(280), group)
        key = [(int(group[k]), data.tobytes()[k : k + 12], k) for k in order]
        assert key == sorted(key)


def test_collisions_are_caught(monkeypatch):
    monkeypatch.setattr(suffix_sort.SuffixSorter, "hashes", lambda self, at, length: np.zeros(len(at), np.uint64) + np.asarray(length, np.uint64))
    data = np.frombuffer(b"abcdefgh" * 3 + b"abcdefzz", np.uint8)
    starts = np.arange(len(data) - 8)
    count = collections.Counter(data.tobytes()[k : k + 8] for k in starts)
    assert suffix_sort.repeated(data, starts, np.zeros(len(starts), int), 8).tolist() == [count[data.tobytes()[k : k + 8]] > 1 for k in starts]


# benchmark windows


def test_windows_equal_their_sql(spark, sql, awkward, nothing):
    columns, want = sql(decontaminate.OP7_SQL, documents=SF, benchmark=SF)
    same(decontaminate.op7_decontaminate(spark, SF), columns, want)
    items = [(0, "Same line, HERE today same line here today other words"), (1, "one TWO"), (2, None), (3, "..."), (4, "x"), (4, "fresh words in another document"), (5, "Élan élan")]
    frame = spark.createDataFrame(items, "item_id long, text string").withColumn("n", F.lit(1))
    once = awkward.dropDuplicates(["doc_id"])
    columns, want = sql(decontaminate.OP7_SQL, documents=once.select("doc_id", "text").toArrow(), benchmark=frame.toArrow())
    same(decontaminate.contamination(once, frame), columns, want)
    same(decontaminate.contamination(once, frame, broadcast_bytes=0), columns, want)  # too many windows to broadcast
    assert decontaminate.contamination(awkward, frame).count() == awkward.count()
    assert decontaminate.contamination(nothing, frame).count() == 0
    assert decontaminate.contamination(once, frame.where("item_id < 0")).where("contaminated").count() == 0
    left = decontaminate.decontaminate(once, frame)
    assert left.columns == once.columns and {r["doc_id"] for r in left.collect()} == {r[0] for r in want if not r[columns.index("contaminated")]}
    text = spark.createDataFrame([(1, "-- one two, three one-TWO four"), (2, "clean")], "doc_id long, text string")
    cleaned = {r["doc_id"]: r["text"] for r in decontaminate.decontaminate(text, frame, "spans").collect()}
    assert cleaned == {1: "-- three four", 2: "clean"}
    nameless = spark.createDataFrame([(None, "one two"), (None, "clean"), (3, "clean")], "doc_id long, text string")
    assert [r["doc_id"] for r in decontaminate.decontaminate(nameless, frame).collect()] == [3]


# fingerprints


def test_fingerprints(spark, awkward, nothing):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    rows = docs.orderBy("doc_id").collect()
    got = {r["doc_id"]: r for r in fingerprints.fingerprints(docs).collect()}
    by_text = collections.defaultdict(set)
    errors = []
    shingles = lambda t: (lambda w: {tuple(w[k : k + 5]) for k in range(len(w) - 4)} or {tuple(w)})(t.lower().split())
    for k, r in enumerate(rows):
        text, after = r["text"], rows[(k + 1) % len(rows)]["text"]
        half = len(text) // 2
        new = text[: len(text) - half] + after[:half]
        own = got[r["doc_id"]]
        assert own["edited_sha256"] == hashlib.sha256(new.encode()).hexdigest() and own["n_chars"] == len(text)
        by_text[text].add(own["fingerprint"])
        a, b = shingles(text), shingles(new)
        if len(a) > 400:
            errors.append(abs(own["near_edited"] - len(a & b) / len(a | b)))
    assert all(len(x) == 1 for x in by_text.values())
    assert np.mean(errors) < 0.05
    assert fingerprints.fingerprints(awkward).count() == awkward.count()
    assert fingerprints.fingerprints(nothing).count() == 0


def test_successors_over_many_buckets(spark, monkeypatch):
    monkeypatch.setattr(fingerprints, "BUCKET_ROWS", 3)
    monkeypatch.setattr(fingerprints, "BUCKETS", 50)
    ids = sorted([*random.Random(2).sample(range(-(10**12), 10**12), 200), *range(70), -(2**62)]) + [2**62]
    got = {r["id"]: r["next"] for r in fingerprints.successors(spark.createDataFrame([(x,) for x in ids], "id long")).collect()}
    assert got == dict(zip(ids, ids[1:] + ids[:1]))


def test_ranges_of_ids_are_even_whatever_the_ids(spark):
    ids = [*range(3000), 2**60, -(2**63), 2**63 - 1, *range(10**15, 10**15 + 500)]
    got = fingerprints.bucketed(spark.createDataFrame([(x,) for x in ids], "id long"), "id", 20).groupBy("bucket").agg(F.count("*").alias("n"), F.min("id").alias("a"), F.max("id").alias("b")).orderBy("a").collect()
    assert max(r["n"] for r in got) <= 80 and sum(r["n"] for r in got) == len(ids)
    assert all(x["b"] < y["a"] for x, y in zip(got, got[1:]))


def test_fingerprints_are_the_sketches_of_plain_python(spark):
    """The whole query over many buckets, with hashes from Spark and everything else recomputed."""
    import math

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    rows = sorted((r["doc_id"], r["text"] or "") for r in docs.collect())
    texts = {d: t for d, t in rows}
    edited = {}
    for k, (d, t) in enumerate(rows):
        half = len(t) // 2
        edited[d] = t[: len(t) - half] + rows[(k + 1) % len(rows)][1][:half]
    lists = []
    for kind, own in (("own", texts), ("edited", edited)):
        for d, t in own.items():
            w = re.split(fingerprints.SPACE, t.lower())
            w = [x for x in w if x]
            lists += [(kind, d, [*w[k : k + 5], *[None] * (5 - len(w[k : k + 5]))]) for k in range(max(1, len(w) - 4)) if w]
    hashed = spark.createDataFrame(lists, "kind string, d long, w array<string>").select("kind", "d", F.expr("xxhash64(w[0], w[1], w[2], w[3], w[4])").alias("h")).collect()
    sets = collections.defaultdict(set)
    for r in hashed:
        sets[r["kind"], r["d"]].add(r["h"])
    top = -(1 << 63) + int(fingerprints.FRACTION * 2**64)
    sketch = {k: {h for h in v if h < top} | {min(v)} for k, v in sets.items()}
    like = lambda a, b: len(a & b) / len(a | b) if a | b else 1.0
    text_of = lambda s: "".join(f"{h & (1 << 64) - 1:016X}" for h in sorted(s))
    after = dict(zip(texts, [*list(texts)[1:], next(iter(texts))]))
    for r in fingerprints.fingerprints(docs).collect():
        own, changed, other = sketch.get(("own", r["doc_id"]), set()), sketch.get(("edited", r["doc_id"]), set()), sketch.get(("own", after[r["doc_id"]]), set())
        assert (r["fingerprint"], r["edited_fingerprint"]) == (text_of(own), text_of(changed))
        assert math.isclose(r["near_edited"], like(own, changed)) and math.isclose(r["near_next"], like(own, other))


def test_sketches_merge(spark):
    a, b = " ".join(f"a{k}" for k in range(300)), " ".join(f"b{k}" for k in range(300))
    df = spark.createDataFrame([(a, b, a + " " + b)], "a string, b string, c string")
    for c in "abc":
        df = fingerprints.sketched(df, c, f"s{c}")
    r = df.select(fingerprints.merged(F.col("sa"), F.col("sb")).alias("m"), "sc", fingerprints.containment(F.col("sa"), F.col("sc")).alias("held")).first()
    assert len(set(r["m"]) ^ set(r["sc"])) <= 6 and r["held"] > 0.9


# the pipeline


def test_pipeline_equals_brute_force(spark):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    docs = {d: t for d, t in docs.items() if t and any(c.isalpha() for c in t)}
    holders = collections.defaultdict(set)
    key = lambda x: x.strip(line_dedup.SPACE).encode().lower()
    for d, t in docs.items():
        for x in t.split("\n"):
            if len(x.strip(line_dedup.SPACE)) >= 10:
                holders[key(x)].add(d)
    docs = {d: "\n".join(x for x in t.split("\n") if len(x.strip(line_dedup.SPACE)) < 10 or min(holders[key(x)]) == d) for d, t in docs.items()}
    kept = {d for d, _, _, k in brute_components(sorted(docs.items())) if k}
    items = [r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    words = lambda t: [w for w in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", t.encode().lower().decode()) if w]
    grams = {tuple(w[k : k + 10]) for w in map(words, items) for k in range(max(1, len(w) - 9))}
    sizes = {len(g) for g in grams}
    dirty = {d for d in kept for w in [words(docs[d])] if any(tuple(w[k : k + n]) in grams for n in sizes for k in range(len(w) - n + 1))}
    rows = corpus_pipeline.run(spark, sf).collect()
    assert {r["doc_id"] for r in rows} == kept - dirty
    from prefrank import _tokenizer_assets

    path = _tokenizer_assets.path(packing.VOCABULARY)
    for d in kept - dirty:
        own = sorted((r["start"], r["length"]) for r in rows if r["doc_id"] == d)
        assert sum(n for _, n in own) == len(packing.encode(docs[d], path))
    filled = collections.Counter()
    for r in rows:
        filled[r["sequence_id"]] += r["length"]
    assert max(filled.values()) <= 2048
    assert json.dumps([name for name, _ in corpus_pipeline.STAGES]) == '["language_id", "line_dedup", "near_dedup", "decontaminate", "packing"]'


def test_pipeline_links_near_copies_from_eighty_percent(spark):
    import corpus_pipeline

    words = [f"w{k}" for k in range(104)]  # 100 shingles; a changed word spoils 5 of them: 2 give 90 of 110
    spoilt = lambda k: " ".join(f"new{x}" if x in range(10, 10 + 20 * k, 20) else w for x, w in enumerate(words))
    texts = [" ".join(words), spoilt(2), "other " + " ".join(f"v{k}" for k in range(50))]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = list(enumerate(texts))
    assert [r[3] for r in brute_components(rows, 85)] == [True] * 3 and [r[3] for r in brute_components(rows, 80)] == [True, False, True]
    assert sorted(r["doc_id"] for r in corpus_pipeline.drop_near_copies(spark, docs, "").collect()) == [0, 2]


def test_pipeline_stages_on_awkward_and_empty_tables(spark, awkward, nothing, tmp_path):
    import corpus_pipeline

    spark.createDataFrame([(1, "x y"), (None, None)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    nameless = awkward.where("doc_id in (4, 7)").withColumn("doc_id", F.lit(None).cast("long"))
    for docs, left in ((nothing, 0), (awkward.union(nameless), None)):
        for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
            before, docs = docs, stage(spark, docs, str(tmp_path))
            n = docs.count()
            assert left is None or n == left
            if k < 4:
                assert docs.columns == awkward.columns and n <= before.count()
        assert left is not None or n >= 8
    assert docs.columns == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]


def test_rows_without_an_id_are_rows(spark):
    text = " ".join(f"t{k}" for k in range(300))
    docs = spark.createDataFrame([(None, text), (5, text), (None, "something else entirely here"), (6, "alone")], "doc_id long, text string")
    got = {(r["doc_id"], r["n_shingles"]): (r["component_id"], r["kept"]) for r in near_dedup.near_components(docs).collect()}
    assert got[5, 296] == (5, True) and got[6, 1] == (6, True) and got[None, 296][0] in (5, None)
    same(substrings.remove_repeats(docs), REPEATS, brute_repeats([tuple(r) for r in docs.collect()], 400))
    assert fingerprints.fingerprints(docs).count() == 4


def test_packed_ids_of_all_documents(spark):
    """ids_crc32, starts and lengths of the whole query against the JSON vocabulary as loaded."""
    import zlib

    from prefrank import _tokenizer_assets
    from tokenizers import Tokenizer

    sf = "/root/testdata/sf0.001"
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = []
    for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect():
        ids = np.array([*t.encode(r["text"] or "", add_special_tokens=False).ids, 0], "<u4")
        want += [(r["doc_id"], k, at, n, zlib.crc32(ids[at : at + n].tobytes())) for k, (at, n) in enumerate(packing.cut(len(ids), packing.CAPACITY))]
    same(packing.op2_best_two_fit(spark, sf), ["doc_id", "piece", "start", "length", "ids_crc32"], want)
