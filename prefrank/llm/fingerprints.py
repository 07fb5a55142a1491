"""Document fingerprints: every shingle hash below a fixed fraction of the hash range.

A sketch's size follows its document's, so sketches of very unequal documents still tell how much of one is in the
other, and the union of two sketches is the sketch of both texts. The smallest hash is always kept too (it survives
unions likewise), so that a text with words never has an empty sketch. Only DataFrame functions run here.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank.llm.common import materialise, maybe_broadcast, table

WORDS = 5
FRACTION = 0.125
SPACE = r"[\x20\x09-\x0D]+"
BUCKET_ROWS = 2000
BUCKETS = 20_000  # of a very large table, whose buckets hold more rows instead
NULL_ID = -(1 << 63)


def shingle_hashes(df: DataFrame, text: str, out: str, words: int = WORDS) -> DataFrame:
    """Adds the hashes of all runs of so many lower-case words; of a shorter text, of the whole sequence."""
    df = df.withColumn("__w", F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), SPACE), ""))
    run = ", ".join(f"get(__w, i + {k})" for k in range(words))
    several = F.expr(f"transform(sequence(0, greatest(0, size(__w) - {words})), i -> xxhash64({run}))")
    return df.withColumn(out, F.when(F.size("__w") == 0, F.array().cast("array<bigint>")).otherwise(several)).drop("__w")


def sketched(df: DataFrame, text: str, out: str, fraction: float = FRACTION, words: int = WORDS) -> DataFrame:
    """Adds the sketch of a text column: its retained hashes, sorted."""
    top = -(1 << 63) + int(fraction * 2**64)
    df = shingle_hashes(df, text, "__h", words)
    kept = F.array_union(F.filter("__h", lambda h: h < F.lit(top)), F.array_compact(F.array(F.array_min("__h"))))
    return df.withColumn(out, F.sort_array(kept)).drop("__h")


def merged(a: Column, b: Column) -> Column:
    """The sketch of two texts together (their smallest guards may leave one hash more)."""
    return F.sort_array(F.array_union(a, b))


def likeness(a: Column, b: Column) -> Column:
    """Estimated resemblance, 0 to 1; 1 for two empty sketches."""
    return F.when(F.size(a) + F.size(b) == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / F.greatest(F.lit(1), F.size(F.array_union(a, b))))


def containment(a: Column, b: Column) -> Column:
    """Estimated share of a's shingles that b has; 1 for an empty a."""
    return F.when(F.size(a) == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / F.size(a))


def printed(sketch: Column) -> Column:
    return F.array_join(F.transform(sketch, lambda h: F.lpad(F.hex(h), 16, "0")), "")


def bucketed(df: DataFrame, column: str, rows: int) -> DataFrame:
    """Adds bucket, the lower end of one of many ranges of a long column that hold at most about 4 * rows rows each.

    Ranges are cut evenly, and those that hold too many rows again, so ids that lie apart or in clumps do no harm. The
    table of cuts has at most a row for every `rows` rows of df, and about BUCKETS in all.
    """
    out = df.withColumn("bucket", F.lit(None).cast("long"))
    ids = df.select(column).withColumn("bucket", F.lit(None).cast("long"))
    while True:
        stats = ids.groupBy("bucket").agg(F.min(column).alias("low"), F.max(column).alias("high"), F.count(column).alias("n"))
        wide = F.col("high").cast("decimal(20,0)") - F.col("low") + 1
        cuts = stats.where((F.col("n") > 4 * rows) & (F.col("high") > F.col("low"))).select("bucket", "low", F.ceil(wide * rows / F.col("n")).cast("decimal(20,0)").alias("width"))
        cuts = materialise(cuts, "cuts")
        if not cuts.limit(1).count():
            return out.withColumn("bucket", F.coalesce("bucket", F.lit(0)))
        finer = F.col("low") + F.floor((F.col(column).cast("decimal(20,0)") - F.col("low")) / F.col("width")) * F.col("width")

        def cut(own: DataFrame, cuts: DataFrame = cuts, finer: Column = finer) -> DataFrame:
            met = own.withColumnRenamed("bucket", "of").join(F.broadcast(cuts), F.col("of").eqNullSafe(F.col("bucket")), "left")
            return met.withColumn("bucket", F.coalesce(finer.cast("long"), "of")).drop("of", "low", "width")

        out, ids = cut(out), cut(ids)


def bucket_rows(n: int) -> int:
    return max(BUCKET_ROWS, n // BUCKETS)


def successors(ids: DataFrame) -> DataFrame:
    """(id, next) for a table of distinct ids; the last one is followed by the first. No task sees more than a few buckets."""
    n = ids.count()
    if n <= 5 * BUCKET_ROWS:
        w = W.orderBy("id")
        return ids.select("id", F.coalesce(F.lead("id").over(w), F.first("id").over(w)).alias("next"))
    by = materialise(bucketed(ids.select("id"), "id", bucket_rows(n)), "buckets")
    w = W.partitionBy("bucket").orderBy("id")
    inner = by.select("bucket", "id", F.lead("id").over(w).alias("next"))
    heads = materialise(by.groupBy("bucket").agg(F.min("id").alias("id")), "heads")
    after = successors(heads.select("id")).join(heads, "id").select("bucket", F.col("next").alias("head"))
    return inner.join(after, "bucket").select("id", F.coalesce("next", "head").alias("next"))


def with_next(docs: DataFrame, fraction: float, words: int) -> DataFrame:
    """docs (doc_id, text) with sketch, next_text and next_sketch: its own, and those of the next document in ascending doc_id.

    Texts are shuffled once, by ranges of doc_id; only the first document of each range is fetched again. Rows with a
    null doc_id come first.
    """
    by = bucketed(docs, "doc_id", bucket_rows(docs.count()))
    lowest = F.coalesce("doc_id", F.lit(NULL_ID))
    heads = materialise(by.groupBy("bucket").agg(F.min(lowest).alias("id")), "heads")
    after = successors(heads.select("id")).join(heads, "id").select("bucket", F.col("next").alias("key"))
    after = materialise(after, "heads")
    wanted = maybe_broadcast(after.select("key"), 16)
    first = docs.withColumn("key", lowest).join(wanted, "key", "left_semi").groupBy("key").agg(F.min_by("text", F.xxhash64("text")).alias("text"))
    first = sketched(first, "text", "sketch", fraction, words).select("key", F.struct("text", "sketch").alias("first"))
    first = materialise(first.join(after, "key").select("bucket", "first"), "heads")
    w = W.partitionBy("bucket").orderBy("doc_id", F.xxhash64("text"))
    own = sketched(by, "text", "sketch", fraction, words)
    within = own.withColumns({"has_next": F.lead(F.lit(True)).over(w), "next_text": F.lead("text").over(w), "next_sketch": F.lead("sketch").over(w)})
    outer = within.join(maybe_broadcast(first, 1 << 16), "bucket", "left")
    pick = lambda own, head: F.when(F.col("has_next"), F.col(own)).otherwise(F.col(head))
    return outer.select("doc_id", "text", "sketch", pick("next_text", "first.text").alias("next_text"), pick("next_sketch", "first.sketch").alias("next_sketch"))


def fingerprints(docs: DataFrame, fraction: float = FRACTION, words: int = WORDS) -> DataFrame:
    """Fingerprints of every row of docs (doc_id, text) and of its edited text, and their likeness.

    The edited text ends with the first characters of the next document in place of its own last floor(n / 2). Null
    and empty texts have no characters and the empty fingerprint. Rows of equal doc_id follow each other by the hash
    of their text; rows with a null one come first. Returns doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next,
    held_edited and held_next (how much of the document the other contains).
    """
    plain = docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text"))
    pairs = with_next(plain, fraction, words)
    n = F.length("text")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), n - half), F.substring(F.coalesce("next_text", F.lit("")), F.lit(1), half))
    pairs = pairs.withColumns({"n_chars": n.cast("long"), "edited": edited}).drop("text", "next_text")
    pairs = sketched(pairs, "edited", "edited_sketch", fraction, words)
    own, changed, after = F.col("sketch"), F.col("edited_sketch"), F.coalesce("next_sketch", F.array().cast("array<bigint>"))
    return pairs.select(
        "doc_id", "n_chars", F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"), printed(own).alias("fingerprint"), printed(changed).alias("edited_fingerprint"),
        likeness(own, changed).alias("near_edited"), likeness(own, after).alias("near_next"), containment(own, changed).alias("held_edited"), containment(own, after).alias("held_next"),
    )


def op8_scaled_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints(table(spark, sf_dir, "documents", "doc_id", "text"))
