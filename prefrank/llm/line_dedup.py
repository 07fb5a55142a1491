"""Reversible line dedup: sharded cuckoo filters in front of exact reference counts.

Three tables hold the index, all written to the shared folder:

* refs(doc_id, digest): which keys a document holds, once each;
* counts(shard, digest, n_docs, owner): the exact reference count of a key and the smallest document holding it;
* filters(shard, blob): one cuckoo filter per shard of the digests, over the keys in counts.

A new batch asks the filters first. Keys that they don't know are new for certain and are appended; only the others
meet the exact table. Deleting documents lowers the counts, takes keys that reach zero out of the filters, and looks
up a new owner where the owner went, so that inserting and then deleting documents leaves the decisions as before. A
table of documents is inserted in blocks, so that its later lines are looked up only where the filters have seen them.
Shards follow the number of keys: before a batch would overfill them, they are dealt anew from the exact table.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from prefrank.llm.common import arrow_map, arrow_rows, discard, materialise, shuffled, slices, table
from prefrank.llm.cuckoo import CuckooFilter

MIN_KEY = 10
SPACE = " \t\n\x0b\x0c\r"
SHARD_KEYS = 500_000
BLOCKS = 2
NULL_ID = (1 << 63) - 1  # stands for a null doc_id: it owns no line that another document holds
COUNTS = "shard int, digest binary, n_docs long, owner long"
FILTERS = "shard int, blob binary"


def key_digest(line: str, min_key: int = MIN_KEY) -> bytes | None:
    """128 bits of the line's key; None for a key too short to be compared."""
    key = line.strip(SPACE)
    return hashlib.blake2b(key.encode().lower(), digest_size=16).digest() if len(key) >= min_key else None


def line_refs(docs: DataFrame, min_key: int = MIN_KEY) -> DataFrame:
    def rows(batch: dict) -> dict:
        out: dict = {"doc_id": [], "digest": []}
        for doc_id, text in zip((NULL_ID if x is None else x for x in batch["doc_id"]), batch["text"]):
            found = {key_digest(x, min_key) for x in (text or "").split("\n")} - {None}
            out["doc_id"] += [doc_id] * len(found)
            out["digest"] += found
        return out

    return arrow_map(docs.select("doc_id", "text"), rows, "doc_id long, digest binary")


def hashes(digests: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(x[:8] for x in digests.to_pylist()), np.uint64)


@dataclass(frozen=True)
class LineIndex:
    """The state of incremental line dedup; insert() and delete() return the next state."""

    refs: DataFrame
    counts: DataFrame
    filters: DataFrame
    shards: int
    min_key: int = MIN_KEY

    @classmethod
    def empty(cls, spark: SparkSession, shards: int = 0, min_key: int = MIN_KEY) -> LineIndex:
        """shards 0: as many as the batches need."""
        return cls(*(spark.createDataFrame([], s) for s in ("doc_id long, digest binary", COUNTS, FILTERS)), shards, min_key)

    def _shard(self) -> Column:
        return F.pmod(F.xxhash64("digest"), F.lit(self.shards)).cast("int").alias("shard")

    def insert(self, docs: DataFrame) -> LineIndex:
        """Adds documents. Their ids must not be in the index yet; a ValueError says so."""
        refs = materialise(line_refs(docs, self.min_key), "line-refs")
        if self.refs.join(refs.select("doc_id").distinct(), "doc_id", "left_semi").limit(1).count():
            raise ValueError("some of these documents are in the index already")
        return self._with(refs)

    def _with(self, refs: DataFrame) -> LineIndex:
        # partial sums meet here, so a line that most documents share costs one row a task
        counted = materialise(refs.groupBy("digest").agg(F.count("*").alias("n_docs"), F.min("doc_id").alias("owner")), "line-batch")
        n, known = counted.count(), self.counts.count()
        need = max(1, -(-(n + known) // SHARD_KEYS))
        own = self if need <= self.shards else self._redealt(max(8, 2 * need))
        batch = counted.select(own._shard(), "digest", "n_docs", "owner")
        if not known:
            return replace(own, refs=refs, counts=batch, filters=materialise(_built(batch), "line-filters"))
        probed = materialise(batch.groupBy("shard").cogroup(own.filters.groupBy("shard")).applyInArrow(_probe, f"{COUNTS}, maybe boolean"), "line-probed")
        old = own.counts.withColumnsRenamed({"n_docs": "n_old", "owner": "owner_old"})
        hits = probed.where("maybe").join(shuffled(old), ["shard", "digest"])
        hits = materialise(hits.select("shard", "digest", (F.col("n_docs") + F.col("n_old")).alias("n_docs"), F.least("owner", "owner_old").alias("owner")), "line-hits")
        # keys that the filters don't know are new for certain; of the others, those that the exact table lacks
        fresh = probed.where("not maybe").drop("maybe").unionByName(probed.where("maybe").join(shuffled(hits), "digest", "left_anti").drop("maybe"))
        counts = materialise(own.counts.join(shuffled(hits), "digest", "left_anti").select("shard", "digest", "n_docs", "owner").unionByName(hits).unionByName(fresh), "line-counts")
        filters = fresh.select("shard", "digest").groupBy("shard").cogroup(own.filters.groupBy("shard")).applyInArrow(_grown, FILTERS)
        return replace(own, refs=own.refs.union(refs), counts=counts, filters=materialise(filters, "line-filters"))

    def _redealt(self, shards: int) -> LineIndex:
        """The same index over so many shards."""
        own = replace(self, shards=shards)
        if not self.counts.limit(1).count():
            return own
        counts = materialise(self.counts.select(own._shard(), "digest", "n_docs", "owner"), "line-counts")
        return replace(own, counts=counts, filters=materialise(_built(counts), "line-filters"))

    def delete(self, doc_ids: DataFrame) -> LineIndex:
        """Takes documents (a column doc_id) out again."""
        ids = doc_ids.select("doc_id").distinct()
        refs = materialise(self.refs.join(ids, "doc_id", "left_anti"), "line-refs")
        lost = self.refs.join(ids, "doc_id", "left_semi").groupBy("digest").agg(F.count("*").alias("n_lost"), F.min("doc_id").alias("lost_owner"))
        left = self.counts.join(lost, "digest", "left").withColumn("n_docs", F.col("n_docs") - F.coalesce("n_lost", F.lit(0)))
        left = materialise(left, "line-left")
        orphans = left.where("n_docs > 0 and lost_owner = owner").select("digest")
        heirs = refs.join(orphans, "digest", "left_semi").groupBy("digest").agg(F.min("doc_id").alias("heir"))
        counts = left.where("n_docs > 0").join(heirs, "digest", "left").select("shard", "digest", "n_docs", F.coalesce("heir", "owner").alias("owner"))
        gone = left.where("n_docs <= 0").select("shard", "digest")
        filters = gone.groupBy("shard").cogroup(self.filters.groupBy("shard")).applyInArrow(_shrunk, FILTERS)
        return replace(self, refs=refs, counts=materialise(counts, "line-counts"), filters=materialise(filters, "line-filters"))

    def _settled(self) -> LineIndex:
        """The index when nothing more is to be inserted or deleted: its filters are removed."""
        discard(self.filters)
        return replace(self, filters=self.refs.sparkSession.createDataFrame([], FILTERS))

    def dropped(self) -> DataFrame:
        """(doc_id, digests): the keys whose lines each document loses."""
        shared = self.counts.where("n_docs > 1").select("digest", "owner")
        lost = self.refs.join(shared, "digest").where("doc_id != owner")
        return lost.groupBy("doc_id").agg(F.collect_set("digest").alias("digests"))

    def apply(self, docs: DataFrame) -> DataFrame:
        """docs (doc_id, text, and what else there is) with text replaced by what is left, and __n_lines and __n_dropped."""
        min_key, at = self.min_key, docs.columns.index("text")
        digests = self.dropped().select(F.col("doc_id").alias("__id"), F.col("digests").alias("__digests"))
        keyed = docs.join(digests, F.coalesce(docs["doc_id"], F.lit(NULL_ID)) == F.col("__id"), "left").select(*(docs[c] for c in docs.columns), "__digests")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for part in slices(batch):
                    kept_texts, n_lines, n_dropped = [], [], []
                    for text, digests in zip(part["text"].to_pylist(), part["__digests"].to_pylist()):
                        lines = (text or "").split("\n")
                        gone = set(digests or ())
                        kept = [x for x in lines if key_digest(x, min_key) not in gone] if gone else lines
                        kept_texts.append("\n".join(kept))
                        n_lines.append(len(lines))
                        n_dropped.append(len(lines) - len(kept))
                    columns = part.columns[:-1]
                    columns[at] = pa.array(kept_texts, pa.string())
                    names = [*part.schema.names[:-1], "__n_lines", "__n_dropped"]
                    yield pa.RecordBatch.from_arrays([*columns, pa.array(n_lines, pa.int64()), pa.array(n_dropped, pa.int64())], names)

        schema = StructType([*docs.schema.fields, StructField("__n_lines", LongType()), StructField("__n_dropped", LongType())])
        return arrow_rows(keyed, run, schema)


def _built(counts: DataFrame) -> DataFrame:
    """Filters over all keys of counts."""
    return arrow_rows(counts.select("shard", "digest").repartition("shard").sortWithinPartitions("shard"), _fresh_filters, FILTERS)


def _fresh_filters(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A filter for each shard of rows that come sorted by shard."""
    shard, parts = None, []

    def built() -> pa.RecordBatch:
        own = np.concatenate(parts)
        made = CuckooFilter(SHARD_KEYS * 6 // 5)
        made.insert(own)
        return pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([made.to_bytes()], pa.binary())], ["shard", "blob"])

    for batch in batches:
        shards = batch["shard"].to_numpy()
        for s in np.unique(shards):
            if shard is not None and s != shard:
                yield built()
                parts = []
            shard = int(s)
            parts.append(hashes(batch["digest"].filter(pa.array(shards == s))))
    if parts:
        yield built()


def _filter_of(rows: pa.Table) -> CuckooFilter:
    return CuckooFilter.from_bytes(rows["blob"][0].as_py()) if rows.num_rows else CuckooFilter(SHARD_KEYS * 6 // 5)


def _blob(shard: int, made: CuckooFilter) -> pa.Table:
    return pa.table({"shard": pa.array([shard], pa.int32()), "blob": pa.array([made.to_bytes()], pa.binary())})


def _probe(batch: pa.Table, filters: pa.Table) -> pa.Table:
    if not batch.num_rows:
        return batch.append_column("maybe", pa.array([], pa.bool_()))
    found = _filter_of(filters).contains(hashes(batch["digest"].combine_chunks()))
    return batch.append_column("maybe", pa.array(found))


def _grown(new: pa.Table, filters: pa.Table) -> pa.Table:
    own = _filter_of(filters)
    if new.num_rows:
        own.insert(hashes(new["digest"].combine_chunks()))
    return _blob((new if new.num_rows else filters)["shard"][0].as_py(), own)


def _shrunk(gone: pa.Table, filters: pa.Table) -> pa.Table:
    own = _filter_of(filters)
    if gone.num_rows:
        own.delete(hashes(gone["digest"].combine_chunks()))
    return _blob((filters if filters.num_rows else gone)["shard"][0].as_py(), own)


def dedup_lines(docs: DataFrame, min_key: int = MIN_KEY) -> DataFrame:
    """Drops every line whose key (stripped, ASCII lower case, at least min_key code points) a smaller document holds.

    Null and empty texts are one empty line. Rows with the same doc_id are one document for the count of holders and
    are each rewritten; rows with a null one are one document after all others. Other columns of docs stay as they are.
    An empty table gives an empty result.
    Returns docs with the text that is left, and __n_lines (before dropping) and __n_dropped.
    """
    refs = materialise(line_refs(docs, min_key), "line-refs")
    index = LineIndex.empty(docs.sparkSession, min_key=min_key)
    for block in range(BLOCKS):
        index = index._with(refs.where(F.pmod(F.xxhash64("doc_id"), F.lit(BLOCKS)) == block))
    return replace(index, refs=refs)._settled().apply(docs)


def rewritten(docs: DataFrame, min_key: int = MIN_KEY) -> DataFrame:
    """docs after dedup_lines, in its own columns; n_chars, where there is one, follows the text."""
    left = dedup_lines(docs, min_key)
    if "n_chars" in docs.columns:
        left = left.withColumn("n_chars", F.length("text").cast("long"))
    return left.select(docs.columns)


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    left = dedup_lines(table(spark, sf_dir, "documents", "doc_id", "text"))
    return left.select("doc_id", F.col("__n_lines").alias("n_lines"), F.col("__n_dropped").alias("n_dropped"), F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


OP3_SQL = r"""
with lines as (
  select doc_id, p.pos, p.line
  from documents, lateral (select unnest(range(len(l))) as pos, unnest(l) as line from (select string_split(coalesce(text, ''), chr(10)) as l)) as p
), keyed as (
  select doc_id, pos, line,
         translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as k
  from lines
), shared as (
  select k, min(doc_id) as owner from keyed where length(k) >= 10 group by k having count(distinct doc_id) > 1
), marked as (
  select keyed.*, shared.owner is not null and shared.owner <> doc_id as gone from keyed left join shared using (k)
)
select doc_id, count(*) as n_lines, count(*) filter (where gone) as n_dropped,
       sha256(coalesce(string_agg(line, chr(10) order by pos) filter (where not gone), '')) as kept_sha256
from marked group by doc_id
"""
