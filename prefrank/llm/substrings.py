"""Removal of byte strings that occur more than once, by a suffix sort dealt over the cluster.

Every window of `depth` bytes is filed under its minimiser, the substring of `GRAM` bytes with the smallest hash in
it. Equal windows have equal minimisers, so each minimiser's windows can be sorted apart from all others. Windows that
follow one another and share a minimiser travel as one stretch of bytes. Only minimisers that occur again are sent at
all, equal texts are one text from the start, and equal stretches are one stretch with a count. The stretches of a
minimiser that very many share (those around a common passage) are cut and dealt again by minimisers twice as long, in
the end by whole windows, and again only those that recur go on; so no task sorts an unbounded group.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from prefrank.llm.common import arrow_rows, materialise, maybe_broadcast, per_process, slices, table
from prefrank.llm.near_dedup import mixed
from prefrank.llm.suffix_sort import BASE, powers, prefix_hashes, repeated

DEPTH = 400
GRAM = 100
CHUNK = 1 << 20
#: Stretches of one minimiser that are sorted together: up to 1.5 million suffixes, some 200 MB in a task. Beyond, they are
#: dealt anew by longer minimisers.
GROUP_ROWS = 5000
BATCH_BYTES = 1 << 20
NULL_ID = -(1 << 63)
LONGS, BYTES = pa.list_(pa.int64()), pa.binary()
RANGES = "array<struct<from:long,to:long>>"


def stretches(raw: bytes, depth: int = DEPTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray]:
    """(minimiser hash, first window) of each run of windows with one minimiser; the last window is at len - depth."""
    gram = min(gram, depth)
    hashes, firsts = [], []
    pw = per_process("substrings", "powers", lambda: powers(CHUNK + (1 << 16)))
    inverse = per_process("substrings", "inverse powers", lambda: powers(CHUNK + (1 << 16), pow(BASE, -1, 1 << 64)))
    for at in range(0, len(raw) - depth + 1, CHUNK):
        own = np.frombuffer(raw[at : at + CHUNK + depth - 1], np.uint8)
        q = prefix_hashes(own, pw)
        h = mixed((q[gram:] - q[:-gram]) * inverse[: len(own) - gram + 1])
        best = (h & np.uint64(0xFFFFFFFFFF000000)) | np.arange(len(h), dtype=np.uint64)
        width, wide = 1, depth - gram + 1
        while 2 * width <= wide:
            best = np.minimum(best[:-width], best[width:])
            width *= 2
        if width < wide:
            best = np.minimum(best[: len(best) - (wide - width)], best[wide - width :])
        pos = (best & np.uint64(0xFFFFFF)).astype(np.int64)
        first = np.flatnonzero(np.r_[True, pos[1:] != pos[:-1]])
        hashes.append(h[pos[first]])
        firsts.append(first + at)
    if not hashes:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return np.concatenate(hashes), np.concatenate(firsts)


def digest(raw: bytes) -> bytes:
    return hashlib.blake2b(raw, digest_size=16).digest()


def surveyed(docs: DataFrame, depth: int, gram: int) -> DataFrame:
    """(doc_id, n_bytes, sha256, node, hashes, firsts) of every row; node tells distinct texts apart."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                out: list[list] = [[], [], [], [], []]
                for text in part["text"].to_pylist():
                    raw = (text or "").encode()
                    hashes, firsts = stretches(raw, depth, gram)
                    for column, value in zip(out, (len(raw), hashlib.sha256(raw).hexdigest(), digest(raw), hashes.view(np.int64), firsts)):
                        column.append(value)
                kinds = (pa.int64(), pa.string(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([part["doc_id"].cast(pa.int64()), *(pa.array(x, k) for x, k in zip(out, kinds))], ["doc_id", "n_bytes", "sha256", "node", "hashes", "firsts"])

    return arrow_rows(docs.select("doc_id", "text"), run, "doc_id long, n_bytes long, sha256 string, node binary, hashes array<long>, firsts array<long>")


def cut_stretches(texts: DataFrame, depth: int) -> DataFrame:
    """(hash, mer, node, first, content): the stretches of texts (text, node, spots) that are to be compared."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                out: list[list] = [[], [], [], [], []]
                for text, node, spots in zip(part["text"].to_pylist(), part["node"].to_pylist(), part["spots"].to_pylist()):
                    raw = text.encode()
                    if digest(raw) != node:  # another text under the same doc_id
                        continue
                    for spot in spots:
                        first, last = spot["first"], spot["last"]
                        content = raw[first : (len(raw) - depth if last is None else last) + depth]
                        for column, value in zip(out, (spot["hash"], digest(content), node, first, content)):
                            column.append(value)
                kinds = (pa.int64(), pa.binary(), pa.binary(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, kinds)], ["hash", "mer", "node", "first", "content"])

    return arrow_rows(texts.select("text", "node", "spots"), run, "hash long, mer binary, node binary, first long, content binary")


def runs_of(flags: np.ndarray, depth: int) -> list[tuple[int, int]]:
    """Byte ranges that the flagged windows cover."""
    at = np.flatnonzero(flags)
    if not len(at):
        return []
    breaks = np.flatnonzero(np.diff(at) > depth)
    return list(zip(at[np.r_[0, breaks + 1]].tolist(), (at[np.r_[breaks, len(at) - 1]] + depth).tolist()))


def sorted_groups(mers: DataFrame, depth: int) -> DataFrame:
    """(mer, ranges) for distinct stretches (hash, mer, content, n): what occurs again within each minimiser's group."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0

        def solved() -> pa.RecordBatch:
            data = np.frombuffer(b"".join(x[2] for x in held), np.uint8)
            lengths = np.array([len(x[2]) for x in held])
            offsets = np.r_[0, lengths.cumsum()[:-1]]
            windows = lengths - depth + 1
            owner = np.repeat(np.arange(len(held)), windows)
            starts = np.arange(windows.sum()) - np.repeat(np.r_[0, windows.cumsum()[:-1]], windows) + offsets[owner]
            hashes = np.array([x[0] for x in held])
            flags = repeated(data, starts, hashes[owner], depth)
            flags |= np.array([x[3] > 1 for x in held])[owner]
            mers_, ranges = [], []
            for x, own in zip(held, np.split(flags, windows.cumsum()[:-1])):
                if found := runs_of(own, depth):
                    mers_.append(x[1])
                    ranges.append([{"from": a, "to": b} for a, b in found])
            return pa.RecordBatch.from_arrays([pa.array(mers_, pa.binary()), pa.array(ranges, pa.list_(pa.struct([("from", pa.int64()), ("to", pa.int64())])))], ["mer", "ranges"])

        for batch in batches:
            for row in zip(*(batch[c].to_pylist() for c in ("hash", "mer", "content", "n"))):
                if held and size >= BATCH_BYTES and row[0] != held[-1][0]:
                    yield solved()
                    held, size = [], 0
                held.append(row)
                size += len(row[2])
        if held:
            yield solved()

    dealt = mers.repartition("hash").sortWithinPartitions("hash")
    return arrow_rows(dealt.select("hash", "mer", "content", "n"), run, f"mer binary, ranges {RANGES}")


def finer_spots(mers: DataFrame, depth: int, gram: int) -> DataFrame:
    """(hash, mer, n, first, last): stretches (hash, mer, content, n) cut by minimisers of `gram` bytes, filed under both hashes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, 1 << 18):
                out: list[list] = [[], [], [], [], []]
                for old, mer, content, n in zip(*(part[c].to_pylist() for c in ("hash", "mer", "content", "n"))):
                    hashes, firsts = stretches(content, depth, gram)
                    k = len(hashes)
                    lasts = np.r_[firsts[1:] - 1, len(content) - depth]
                    for column, value in zip(out, (mixed(hashes ^ mixed(np.full(k, old & (1 << 64) - 1, np.uint64))).view(np.int64), [mer] * k, [n] * k, firsts, lasts)):
                        column.extend(value)
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, (pa.int64(), BYTES, pa.int64(), pa.int64(), pa.int64()))], ["hash", "mer", "n", "first", "last"])

    return arrow_rows(mers.select("hash", "mer", "content", "n"), run, "hash long, mer binary, n long, first long, last long")


def recut(mers: DataFrame, depth: int, gram: int, group_rows: int) -> DataFrame:
    """(mer, ranges) for stretches whose minimisers are shared by too many: the same by minimisers of `gram` bytes."""
    spots = materialise(finer_spots(mers, depth, gram), "finer")
    again = materialise(spots.groupBy("hash").agg(F.sum("n").alias("c")).where("c > 1").select("hash"), "again")
    wanted = materialise(spots.join(again, "hash"), "wanted")
    contents = materialise(mers.select(F.col("mer").alias("whole"), F.col("content").alias("of")), "wholes")
    pieces = wanted.withColumnRenamed("mer", "whole").join(contents, "whole").withColumn("content", F.expr(f"substring(of, int(first + 1), int(last - first + {depth}))"))
    pieces = materialise(pieces.select("whole", "hash", "first", "n", "content", F.unhex(F.sha2("content", 256)).alias("mer")), "pieces")
    found = sorted_or_recut(distinct_stretches(pieces), depth, gram, group_rows)
    ranges = pieces.select("whole", "first", "mer").join(found, "mer").select(F.col("whole").alias("mer"), moved("ranges", F.col("first")))
    return ranges.groupBy("mer").agg(F.flatten(F.collect_list("ranges")).alias("ranges"))


def distinct_stretches(mers: DataFrame) -> DataFrame:
    """(hash, mer, content, n) of stretches (hash, mer, content, n), equal byte by byte."""
    return materialise(mers.groupBy("hash", "mer", "content").agg(F.sum("n").alias("n")), "distinct")


def moved(ranges: str, by: Column) -> Column:
    return F.transform(ranges, lambda r: F.struct((r["from"] + by).alias("from"), (r["to"] + by).alias("to"))).alias("ranges")


def sorted_or_recut(distinct: DataFrame, depth: int, gram: int, group_rows: int) -> DataFrame:
    """(mer, ranges): small groups are sorted, large ones dealt anew. Under whole windows, all of a group are equal."""
    sizes = distinct.groupBy("hash").agg(F.count("*").alias("rows"))
    hot = materialise(sizes.where(F.col("rows") > group_rows).select("hash"), "hot")
    if gram >= depth or not hot.limit(1).count():
        return sorted_groups(distinct, depth)
    cool = sorted_groups(distinct.join(hot, "hash", "left_anti"), depth)
    return cool.union(recut(materialise(distinct.join(hot, "hash", "left_semi"), "hot-stretches"), depth, min(2 * gram, depth), group_rows))


def merged_ranges(ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1][1]:
            out[-1] = out[-1][0], max(b, out[-1][1])
        else:
            out.append((a, b))
    return out


def repeated_ranges(docs: DataFrame, depth: int = DEPTH, gram: int = GRAM, group_rows: int = GROUP_ROWS) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(survey with copies, candidate texts, ranges by node) of docs."""
    key = F.coalesce("doc_id", F.lit(NULL_ID)).alias("key")  # rows of one key are told apart by their texts
    survey = materialise(surveyed(docs, depth, gram), "survey")
    classes = survey.where(F.col("n_bytes") >= depth).groupBy("node").agg(F.count("*").alias("copies"), F.min(key).alias("head"))
    classes = materialise(classes, "classes")
    heads = survey.join(classes, "node").where(key == F.col("head")).dropDuplicates(["node"]).select("node", "head", "hashes", "firsts")
    spots = heads.select("node", "head", F.posexplode("hashes").alias("k", "hash"), "firsts")
    spots = spots.select("node", "head", "hash", F.get("firsts", F.col("k")).alias("first"), (F.get("firsts", F.col("k") + 1) - 1).alias("last"))
    spots = materialise(spots, "spots")
    # written, so that the join has two plain shuffles, whose hot keys are split
    again = materialise(spots.groupBy("hash").agg(F.count("*").alias("n")).where("n > 1").select("hash"), "again")
    wanted = spots.join(again, "hash").groupBy("node", "head").agg(F.collect_list(F.struct("hash", "first", "last")).alias("spots"))
    wanted = materialise(wanted.withColumnRenamed("head", "key"), "wanted")
    ids = maybe_broadcast(wanted.select("key").distinct(), 16)
    texts = materialise(docs.select(key, "text").where("text is not null").join(ids, "key", "left_semi"), "texts")
    mers = materialise(cut_stretches(texts.join(wanted, "key"), depth).dropDuplicates(["node", "first"]), "stretches")
    found = sorted_or_recut(distinct_stretches(mers.withColumn("n", F.lit(1).cast("long"))), depth, gram, group_rows)
    by_node = mers.select("mer", "node", "first").join(found, "mer").select("node", moved("ranges", F.col("first")))
    by_node = by_node.groupBy("node").agg(F.flatten(F.collect_list("ranges")).alias("ranges"))
    return survey.drop("hashes", "firsts").join(classes.select("node", "copies"), "node", "left"), texts.join(wanted.select("node", "key"), "key"), by_node


def remove_repeats(docs: DataFrame, depth: int = DEPTH, gram: int = GRAM, group_rows: int = GROUP_ROWS) -> DataFrame:
    """Removes from every row of docs (doc_id, text) each byte that a string of `depth` bytes covers which also starts elsewhere.

    Texts are UTF-8 bytes, null is empty; strings don't cross documents, and are judged on the input. Every row is a
    document of its own, whatever its id, null included; rows that repeat an id and text lose it like any copies. Other
    columns are not read. An empty table gives an empty result. Returns doc_id, n_bytes, n_removed, n_spans, kept_sha256 and kept, the bytes
    that are left where only part of a text went (null where all or nothing did).
    """
    survey, texts, ranges = repeated_ranges(docs, depth, gram, group_rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                out: list[list] = [[], [], [], [], []]
                for text, node, found in zip(part["text"].to_pylist(), part["node"].to_pylist(), part["ranges"].to_pylist()):
                    raw = text.encode()
                    if digest(raw) != node:
                        continue
                    gone = merged_ranges([(r["from"], r["to"]) for r in found])
                    kept = b"".join(raw[a:b] for a, b in zip([0, *(b for _, b in gone)], [*(a for a, _ in gone), len(raw)]))
                    for column, value in zip(out, (node, len(raw) - len(kept), len(gone), hashlib.sha256(kept).hexdigest(), kept)):
                        column.append(value)
                kinds = (pa.binary(), pa.int64(), pa.int64(), pa.string(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, kinds)], ["node", "removed", "spans", "left", "kept"])

    parts = arrow_rows(texts.join(ranges, "node"), run, "node binary, removed long, spans long, left string, kept binary").dropDuplicates(["node"])
    all_ = survey.join(parts, "node", "left")
    copied = F.coalesce(F.col("copies") > 1, F.lit(False))
    return all_.select(
        "doc_id", "n_bytes", F.when(copied, F.col("n_bytes")).otherwise(F.coalesce("removed", F.lit(0))).alias("n_removed"), F.when(copied, 1).otherwise(F.coalesce("spans", F.lit(0))).alias("n_spans"),
        F.when(copied, F.sha2(F.lit(b""), 256)).otherwise(F.coalesce("left", "sha256")).alias("kept_sha256"), F.when(~copied, F.col("kept")).alias("kept"),
    )


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents", "doc_id", "text")).drop("kept")
