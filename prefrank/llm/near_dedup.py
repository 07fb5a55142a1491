"""Near-duplicate detection by tensored MinHash banding, confirmed on the full shingle sets.

Every document gets two small collections of t sub-keys, each made of a few minima. A table of the LSH index is a pair
(i, j), its key the i-th sub-key of the first collection with the j-th of the second: t*t tables from 2*t sub-keys.
The tables are joined in two steps, first on the first half alone, so that only documents that share a half are
combined with the other half.

Equal sets are one node from the start. Within a bucket only stars are compared: everyone with the most connected
member, first; later rounds compare what the confirmed links have not joined yet. What stays apart in a bucket then is
joined on the rarest of its shingles alone: two sets that are similar enough share one of these, however many members a
bucket has. A pair is left out only when its members are connected already or when a link is impossible: shingles that
no other candidate has cannot be shared, so each node's other shingles bound every intersection.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefrank.llm.common import arrow_rows, discard, materialise, maybe_broadcast, per_process, shuffled, slices, table
from prefrank.llm.components import connected_components

WORDS = 5
PERCENT = 85
NULL_ID = (1 << 63) - 1  # stands for a null doc_id within the graph: after all others
HALF_KEYS = 8
MINIMA = 2
STAR_ROUNDS = 4
SIGNATURE = "doc_id long, n_shingles long, digest binary, half_a array<long>, half_b array<long>"
MIX = np.uint64(0xBF58476D1CE4E5B9)


class WordHashes(dict):
    """64-bit hashes of words, kept while they are few."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 100_000:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * MIX
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_set(text: str | None, cache: WordHashes, words: int = WORDS) -> np.ndarray:
    """Sorted distinct hashes of the runs of so many words; of a shorter text, the whole sequence as one."""
    tokens = (text or "").encode().lower().split()
    if not tokens:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(cache.__getitem__, tokens), np.uint64, len(tokens))
    width = min(words, len(h))
    out = np.full(len(h) - width + 1, width, np.uint64)
    for k in range(width):
        out = mixed(out + h[k : len(h) - width + 1 + k])
    return np.unique(out)


def coefficients(count: int) -> tuple[np.ndarray, np.ndarray]:
    salt = mixed(np.arange(1, 2 * count + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return salt[:count], salt[count:] | np.uint64(1)


def minima(shingles: np.ndarray, count: int, block: int = 1 << 15) -> np.ndarray:
    """count independent minima over the set, a block of shingles at a time."""
    salt, odd = coefficients(count)
    best = np.full(count, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(shingles), block):
        own = shingles[at : at + block]
        for k in range(count):
            y = (own ^ salt[k]) * odd[k]
            best[k] = min(best[k], (y ^ (y >> np.uint64(32))).min())
    return best


def half_keys(shingles: np.ndarray, half: int, each: int) -> np.ndarray:
    """The two collections, as rows: 2 x half keys, each of so many minima."""
    m = minima(shingles, 2 * half * each).reshape(2, half, each)
    key = np.zeros((2, half), np.uint64)
    for k in range(each):
        key = mixed(key + m[:, :, k])
    return key


def signatures(docs: DataFrame, words: int, half: int, each: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = per_process("near", "words", WordHashes)
        for batch in batches:
            for part in slices(batch):
                n, digest, a, b = [], [], [], []
                for text in part["text"].to_pylist():
                    own = shingle_set(text, cache, words)
                    keys = half_keys(own, half, each).view(np.int64) if len(own) else np.zeros((2, 0), np.int64)
                    n.append(len(own))
                    digest.append(hashlib.blake2b(own.tobytes(), digest_size=16).digest())
                    a.append(keys[0])
                    b.append(keys[1])
                longs = pa.list_(pa.int64())
                yield pa.RecordBatch.from_arrays([part["doc_id"].cast(pa.int64()), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(a, longs), pa.array(b, longs)], ["doc_id", "n_shingles", "digest", "half_a", "half_b"])

    return arrow_rows(docs.select("doc_id", "text"), run, SIGNATURE)


def shingle_sets(docs: DataFrame, words: int) -> DataFrame:
    """(doc_id, digest, shingles) of docs (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = per_process("near", "words", WordHashes)
        for batch in batches:
            for part in slices(batch):
                sets = [shingle_set(text, cache, words).view(np.int64) for text in part["text"].to_pylist()]
                digests = [hashlib.blake2b(x.tobytes(), digest_size=16).digest() for x in sets]
                yield pa.RecordBatch.from_arrays([part["doc_id"].cast(pa.int64()), pa.array(digests, pa.binary()), pa.array(sets, pa.list_(pa.int64()))], ["doc_id", "digest", "shingles"])

    return arrow_rows(docs.select("doc_id", "text"), run, "doc_id long, digest binary, shingles array<long>")


def rare_pairs(sets: DataFrame, percent: int) -> DataFrame:
    """(a, b) with a < b: sets (doc_id, part, shingles) of different parts that share one of their rarest shingles and can be
    similar enough.

    Shingles are put in one order, rarest first. Of two sets that are similar enough, the first n - ceil(n * percent /
    100) + 1 shingles of each have one in common; and from the first common one on, the rest of either set must hold what
    the two need to share. So no link is lost, and only what few sets hold is ever joined on.
    """
    flat = sets.select("doc_id", F.explode("shingles").alias("s"))
    often = materialise(flat.groupBy("s").agg(F.count("*").alias("c")).where("c > 1"), "near-often")
    shared = flat.join(often, "s").groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("c", "s"))).alias("shared"))
    ordered = sets.select("doc_id", "part", F.size("shingles").alias("n")).join(shared, "doc_id")
    # shingles held alone come first, and join nothing: what they leave of the prefix is taken from the shared ones
    left = F.expr(f"n - cast(ceil(n * {percent} / 100) as int) + 1 - (n - size(shared))")
    prefix = ordered.where(left > 0).select("doc_id", "part", "n", F.expr("n - size(shared)").alias("alone"), F.posexplode(F.slice("shared", F.lit(1), left)).alias("at", "x"))
    prefix = materialise(prefix.select("doc_id", "part", "n", (F.col("n") - F.col("alone") - F.col("at")).alias("rest"), "x.s"), "near-prefix")
    far = prefix.select(F.col("doc_id").alias("b"), F.col("part").alias("part_b"), F.col("n").alias("m"), F.col("rest").alias("rest_b"), "s")
    fits = f"100 * least(n, m) >= {percent} * greatest(n, m) and (100 + {percent}) * least(rest, rest_b) >= {percent} * (n + m)"
    pairs = materialise(prefix.withColumnRenamed("doc_id", "a").join(far, "s").where(f"a < b and part != part_b and {fits}").select("a", "b").distinct(), "near-rare")
    discard(often, prefix)
    return pairs


def shared_tables(nodes: DataFrame) -> DataFrame:
    """(bucket, node, n, i, j, c): the members of every table key that at least two nodes have."""
    first = nodes.select("node", "n", "half_b", F.posexplode("half_a").alias("i", "a"))
    first = first.withColumn("a", F.xxhash64("i", "a"))
    often = materialise(first.groupBy("a").agg(F.count("*").alias("c")).where("c > 1").select("a"), "near-often")
    both = first.join(often, "a").select("node", "n", "i", "a", F.posexplode("half_b").alias("j", "b"))
    both = materialise(both.select("node", "n", "i", "j", F.xxhash64("a", "j", "b").alias("bucket")), "near-keys")
    often = materialise(both.groupBy("bucket").agg(F.count("*").alias("c")).where("c > 1"), "near-often")
    return both.join(often, "bucket")


def common_shingles(sets: DataFrame) -> DataFrame:
    """(node, m): how many shingles of each set some other set has too."""
    holders = sets.select("doc_id", F.explode("shingles").alias("s")).groupBy("s").agg(F.count("*").alias("c"), F.min("doc_id").alias("doc_id"))
    alone = holders.where("c = 1").groupBy("doc_id").agg(F.count("*").alias("u"))
    return sets.select("doc_id", F.size("shingles").alias("n_")).join(alone, "doc_id", "left").select(F.col("doc_id").alias("node"), (F.col("n_") - F.coalesce("u", F.lit(0))).alias("m"))


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) that are links on their full sets."""
    left, right = sets.toDF("a", "of_a"), sets.toDF("b", "of_b")
    both = pairs.join(left, "a").join(right, "b")
    same = F.size(F.array_intersect("of_a", "of_b"))
    union = F.size("of_a") + F.size("of_b") - same
    return both.where(100 * same >= percent * union).select("a", "b")


def near_components(docs: DataFrame, percent: int = PERCENT, words: int = WORDS, half: int = HALF_KEYS, each: int = MINIMA, star_rounds: int = STAR_ROUNDS) -> DataFrame:
    """The component of every row of docs (doc_id, text): doc_id, n_shingles, component_id, kept.

    Documents are linked when 100 * intersection >= percent * union of their sets of word runs (ASCII lower case, split
    at ASCII white space). Null, empty and white texts have the empty set and are linked with nothing. Rows of equal
    doc_id are one document in the graph, and each gets its row; if their texts differ, the one whose set has the smallest
    digest speaks for the id where it is the smallest of its class. Rows with a null doc_id are one document too, after
    all others: it is kept, with a null component_id, unless it is a copy. Other columns are ignored. An empty table gives
    an empty result.

    half and each set the recall of the index at similarity s: a link is missed with a chance of about
    2 * (1 - s**each)**half, 7e-5 at 0.85 by default, and far less above.
    """
    docs = docs.select(F.coalesce("doc_id", F.lit(NULL_ID)).alias("doc_id"), "text")
    signed = materialise(signatures(docs, words, half, each), "near-signatures")
    full = signed.where("n_shingles > 0")
    # heads and the like are written, so that joins have two plain shuffles, whose hot keys are split
    heads = materialise(full.groupBy("digest").agg(F.min("doc_id").alias("node")), "near-heads")
    members = materialise(full.select("doc_id", "n_shingles", "digest").join(shuffled(heads), "digest").drop("digest"), "near-members")
    one = materialise(heads.groupBy("node").agg(F.min("digest").alias("digest")), "near-heads")
    nodes = full.join(shuffled(one.withColumnRenamed("node", "doc_id")), ["doc_id", "digest"], "left_semi")
    nodes = nodes.select(F.col("doc_id").alias("node"), F.col("n_shingles").alias("n"), "half_a", "half_b").dropDuplicates(["node"])
    shared = materialise(shared_tables(nodes), "near-shared")
    weight = shared.groupBy("node").agg(F.sum("c").alias("weight"))
    first = shared
    shared = materialise(shared.join(weight, "node").select("bucket", "node", "n", "weight"), "near-shared")
    discard(first)
    wanted = maybe_broadcast(materialise(shared.select(F.col("node").alias("doc_id")).distinct(), "near-wanted"), 16)
    sets = shingle_sets(docs.join(wanted, "doc_id", "left_semi"), words).join(shuffled(one.withColumnRenamed("node", "doc_id")), ["doc_id", "digest"], "left_semi")
    sets = materialise(sets.drop("digest").dropDuplicates(["doc_id"]), "near-sets")
    first, shared = shared, materialise(shared.join(common_shingles(sets), "node").where(F.expr(f"100 * m >= {percent} * n")), "near-open")
    discard(first)

    fits = F.expr(f"100 * least(m, m_far) >= {percent} * (n + n_far - least(m, m_far))")
    links = docs.sparkSession.createDataFrame([], "a long, b long")
    tried = links
    parts = shared.withColumn("part", F.col("node"))
    for turn in range(star_rounds):
        # the hub of a bucket: its most connected member, later another one
        rank = F.struct("weight", -F.col("node")) if not turn else F.struct(F.xxhash64(F.lit(turn), "node"), -F.col("node"))
        hubs = parts.groupBy("bucket").agg(F.max_by(F.struct("node", "n", "m", "part"), rank).alias("hub"), F.min("part").alias("low"), F.max("part").alias("high"))
        hubs = hubs.where("low != high").select("bucket", *(F.col(f"hub.{c}").alias(f"{c}_far") for c in ("node", "n", "m", "part")))
        stars = parts.join(hubs, "bucket").where("part != part_far").where(fits)
        stars = stars.select(F.least("node", "node_far").alias("a"), F.greatest("node", "node_far").alias("b")).distinct()
        stars = materialise(stars.join(shuffled(tried), ["a", "b"], "left_anti"), "near-stars")
        if not stars.limit(1).count():
            break
        tried = tried.union(stars)
        found = materialise(confirmed(stars, sets, percent), "near-links")
        links = links.union(found)
        if turn:
            discard(parts)
        parts = parted(shared, links)
        if found.count() * 20 < stars.count():  # hubs no longer join much
            break
    open_ = parts.groupBy("bucket").agg(F.min("part").alias("low"), F.max("part").alias("high")).where("low != high").select("bucket")
    apart = materialise(parts.join(open_, "bucket").select("node", "part").distinct(), "near-apart")
    rest = rare_pairs(sets.join(apart.withColumnRenamed("node", "doc_id"), "doc_id"), percent)
    rest = materialise(rest.join(shuffled(tried), ["a", "b"], "left_anti"), "near-rest")
    links = links.union(materialise(confirmed(rest, sets, percent), "near-links"))
    groups = connected_components(links).toDF("node", "component_id")
    named = members.join(groups, "node", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "node").alias("component_id"))
    bare = signed.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    known = lambda c: F.nullif(F.col(c), F.lit(NULL_ID)).alias(c)
    return named.union(bare).select(known("doc_id"), "n_shingles", known("component_id"), (F.col("doc_id") == F.col("component_id")).alias("kept"))


def parted(shared: DataFrame, links: DataFrame) -> DataFrame:
    """shared with part, the component that the links so far give its node."""
    groups = connected_components(links).toDF("node", "part_")
    return materialise(shared.join(groups, "node", "left").withColumn("part", F.coalesce("part_", "node")).drop("part_"), "near-parts")


def op4_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_components(table(spark, sf_dir, "documents", "doc_id", "text"))


OP4_SQL = r"""
with recursive words as (
  select doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') as w
  from documents
), sets as (
  select doc_id, case when len(w) = 0 then []::varchar[]
    when len(w) < 5 then [array_to_string(w, ' ')]
    else list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(list_slice(w, i, i + 4), ' '))) end as s
  from words
), flat as (select doc_id, len(s) as n, unnest(s) as g from sets),
classes as (select doc_id, n, md5(array_to_string(list_sort(list(g)), '|')) as h from flat group by doc_id, n),
heads as (select h, min(doc_id) as node from classes group by h),
own as (select node, n, g from flat join heads on flat.doc_id = heads.node),
common as (select a.node as x, b.node as y, count(*) as c, any_value(a.n) as nx, any_value(b.n) as ny
           from own a join own b on a.g = b.g and a.node <> b.node and 100 * least(a.n, b.n) >= 85 * greatest(a.n, b.n) group by a.node, b.node),
links as (select x, y from common where 100 * c >= 85 * (nx + ny - c)),
reach as (select node, node as head from heads union select reach.node, links.y from reach join links on reach.head = links.x),
named as (select node, min(head) as component_id from reach group by node)
select sets.doc_id, len(s) as n_shingles, coalesce(component_id, sets.doc_id) as component_id, sets.doc_id = coalesce(component_id, sets.doc_id) as kept
from sets left join classes on sets.doc_id = classes.doc_id left join heads on classes.h = heads.h left join named on named.node = heads.node
"""
