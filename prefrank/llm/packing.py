"""Best-two-fit packing of tokenised documents into fixed-length sequences.

Documents are tokenised where they are read; from then on only lengths travel.
A histogram of the piece lengths (at most `capacity` rows, whatever the corpus)
goes to the driver, which fills one bin greedily with the longest pieces that
fit, then swaps the bin's smallest piece for the two unpacked pieces that fill
the widened gap most tightly, and repeats that bin as long as the stock of its
lengths lasts. The plan is a list of such patterns; pieces find their place in
it by their rank among pieces of their length.
"""

from __future__ import annotations

import base64
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank.llm.common import arrow_rows, materialise, per_process, slices, table

CAPACITY = 2048
SEPARATOR = 0
SPECIAL = {"<|endoftext|>": 50256}  # the added token of the JSON file
VOCABULARY = "byte_bpe_50k.tiktoken"
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def encoder(path: str):
    """The public byte-level BPE; its ids equal those of the JSON file of the same vocabulary (a test compares them)."""

    def load():
        from prefrank import _tokenizer_assets
        import tiktoken

        with open(path) as lines:
            ranks = {base64.b64decode(token): int(rank) for token, rank in map(str.split, lines)}
        return tiktoken.Encoding("bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=SPECIAL)

    return per_process("packing", path, load)


def encode(text: str | None, path: str) -> np.ndarray:
    """Ids and the separator. The added token's string is that token, as in the JSON file as loaded."""
    ids = encoder(path).encode_to_numpy(text, allowed_special="all") if text else ()
    return np.append(np.asarray(ids, "<u4"), np.uint32(SEPARATOR)).astype("<u4", copy=False)


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n tokens; the first takes the remainder."""
    first = n % capacity or capacity
    return [(0, first)] + [(at, capacity) for at in range(first, n, capacity)]


def tokenised_pieces(docs: DataFrame, capacity: int = CAPACITY, tokenizer_path: str | None = None) -> DataFrame:
    """One row per piece of every document; null text counts as empty, and every document ends with the separator."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from prefrank import _tokenizer_assets

        path = tokenizer_path or _tokenizer_assets.path(VOCABULARY)
        for batch in batches:
            for part in slices(batch):
                out: list[list] = [[], [], [], [], []]
                for doc_id, text in zip(part["doc_id"].to_pylist(), part["text"].to_pylist()):
                    ids = encode(text, path)
                    for k, (at, n) in enumerate(cut(len(ids), capacity)):
                        for column, value in zip(out, (doc_id, k, at, n, zlib.crc32(ids[at : at + n].tobytes()))):
                            column.append(value)
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, kinds)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return arrow_rows(docs.select("doc_id", "text"), run, PIECES)


def fill(stock: np.ndarray, capacity: int) -> list[int]:
    """Lengths of the next bin, longest first. stock[n]: unpacked pieces of length n; it is left as it was."""
    left, bin_, gap = stock.copy(), [], capacity
    while len(fits := np.flatnonzero(left[: gap + 1])):
        bin_.append(int(fits[-1]))
        left[fits[-1]] -= 1
        gap -= int(fits[-1])
    if gap and len(bin_) > 1 and (pair := tightest_pair(left, gap + bin_[-1])) and sum(pair) > bin_[-1]:
        bin_[-1:] = pair
    return sorted(bin_, reverse=True)


def tightest_pair(stock: np.ndarray, gap: int) -> list[int] | None:
    """Two pieces in stock with the largest sum that is at most gap."""
    have = np.flatnonzero(stock[:gap])
    if not len(have):
        return None
    partner = np.searchsorted(have, gap - have, side="right") - 1
    partner = np.minimum(partner, np.arange(len(have)))
    alone = (partner == np.arange(len(have))) & (stock[have] < 2)
    partner = np.where(alone, partner - 1, partner)
    total = np.where(partner >= 0, have + have[np.maximum(partner, 0)], -1)
    best = int(total.argmax())
    return [int(have[best]), int(have[partner[best]])] if total[best] > 0 else None


def plan_bins(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, list[int]]]:
    """(how many bins, lengths in each) until the stock is used up."""
    stock = np.zeros(capacity + 1, np.int64)
    for length, count in histogram.items():
        stock[length] = count
    plan = []
    while stock.any():
        lengths, each = np.unique(bin_ := fill(stock, capacity), return_counts=True)
        times = int((stock[lengths] // each).min())
        stock[lengths] -= times * each
        plan.append((times, bin_))
    return plan


def slots(plan: list[tuple[int, list[int]]]) -> dict[int, np.ndarray]:
    """Per length, rows (first rank, first bin, pieces of that length in a bin, offset of the first of them), by rank."""
    found: dict[int, list] = {}
    used: dict[int, int] = {}
    first_bin = 0
    for times, bin_ in plan:
        at = 0
        for length in dict.fromkeys(bin_):
            each = bin_.count(length)
            found.setdefault(length, []).append((used.get(length, 0), first_bin, each, at))
            used[length] = used.get(length, 0) + times * each
            at += each * length
        first_bin += times
    return {length: np.array(rows, np.int64) for length, rows in found.items()}


def ranked(pieces: DataFrame, total: int, group_rows: int = 1_000_000) -> DataFrame:
    """Adds each piece's rank among those of its length. A common length is dealt over salts, so no task takes it whole."""
    salts = max(64, total // group_rows)
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(salts)))
    before = W.partitionBy("length").orderBy("salt").rowsBetween(W.unboundedPreceding, -1)
    counts = salted.groupBy("length", "salt").agg(F.count("*").alias("n"))
    counts = counts.select("length", "salt", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    inside = F.row_number().over(W.partitionBy("length", "salt").orderBy("doc_id", "piece", "ids_crc32")) - 1
    return salted.withColumn("inside", inside).join(counts, ["length", "salt"]).withColumn("rank", F.col("before") + F.col("inside")).drop("salt", "inside", "before")


def pack(docs: DataFrame, capacity: int = CAPACITY, tokenizer_path: str | None = None) -> DataFrame:
    """Packs every row of docs (doc_id, text).

    Null and empty texts hold the separator alone; repeated rows are packed once each; other columns are ignored;
    an empty table gives an empty result. Returns doc_id, piece, start, length, ids_crc32, sequence_id, offset.
    """
    pieces = materialise(tokenised_pieces(docs, capacity, tokenizer_path), "pieces")
    histogram = {r["length"]: r["count"] for r in pieces.groupBy("length").count().collect()}  # at most `capacity` rows
    places = slots(plan_bins(histogram, capacity))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = (batch[c].to_numpy(zero_copy_only=False).astype(np.int64) for c in ("length", "rank"))
            sequence, offset = np.zeros_like(length), np.zeros_like(length)
            for n in np.unique(length):
                own = length == n
                first, bin_, each, at = places[int(n)][np.searchsorted(places[int(n)][:, 0], rank[own], side="right") - 1].T
                sequence[own], offset[own] = bin_ + (rank[own] - first) // each, at + (rank[own] - first) % each * n
            kept = [batch[c] for c in ("doc_id", "piece", "start", "length", "ids_crc32")]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(sequence), pa.array(offset)], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    with_rank = ranked(pieces, sum(histogram.values())).select("doc_id", "piece", "start", "length", "ids_crc32", "rank")
    return arrow_rows(with_rank, run, f"{PIECES}, sequence_id long, offset long")


def op2_best_two_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents", "doc_id", "text"))
