"""Benchmark decontamination: a broadcast hash set of item windows, scanned against every document's words.

Only DataFrame functions run here. Every window of an item is filed under two neighbouring words, the longest one and
the one beside it, which are the least likely to be common. Documents' pairs of words probe that set one by one; where a
pair agrees, the whole window is compared, character by character.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from prefrank.llm.common import BROADCAST_BYTES, materialise, table

WINDOW = 10
GAPS = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def words_of(text: Column) -> Column:
    """The runs of letters, digits and characters beyond ASCII, in ASCII lower case."""
    return F.array_remove(F.split(F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER), GAPS), "")


def pair_key(first: Column, second: Column) -> Column:
    """What two neighbouring words are filed under; words that stand alone have a null second one."""
    return F.xxhash64(first, second)


def item_windows(items: DataFrame, window: int = WINDOW) -> DataFrame:
    """(key, before, size, words, item): each item's windows; before: words ahead of the pair that the key stands for."""
    words = items.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item"), words_of(F.col("text")).alias("w"))
    windows = words.where("size(w) > 0").select("item", F.explode(F.expr(f"transform(sequence(1, greatest(1, size(w) - {window - 1})), i -> slice(w, i, {window}))")).alias("w"))
    longest = F.expr("array_max(transform(w, (x, k) -> struct(length(x) as n, x as word, -k as k)))")
    before = F.greatest(F.lit(0), F.least(-F.col("longest.k"), F.size("w") - 2)).cast("int")
    at = windows.distinct().withColumn("longest", longest).withColumn("before", before)
    return at.select(pair_key(F.get("w", F.col("before")), F.get("w", F.col("before") + 1)).alias("key"), "before", F.size("w").alias("size"), F.array_join("w", " ").alias("words"), "item")


def window_hits(docs: DataFrame, items: DataFrame, window: int = WINDOW, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """(row, doc_id, n_words, start, size, item): the occurrences of item windows, and at least a row with null item per document.

    The windows are broadcast if they take at most broadcast_bytes. Beyond, pairs are shuffled without their texts, and
    texts meet only the pairs that agree.
    """
    filed = materialise(item_windows(items, window), "windows")
    bytes_, singles = filed.agg(F.sum(F.octet_length("words") + F.octet_length("item") + 96), F.count(F.when(F.col("size") == 1, 1))).first()
    words = docs.select("doc_id", F.monotonically_increasing_id().alias("row"), words_of(F.col("text")).alias("w"))
    if (bytes_ or 0) > broadcast_bytes:
        words = materialise(words, "words")
    # the last entry has no word and is the row that every document keeps
    flat = words.select("row", "doc_id", "w", F.posexplode(F.concat("w", F.array(F.lit(None).cast("string")))).alias("pos", "word"))
    key = F.when(F.col("word").isNotNull(), pair_key(F.col("word"), F.get("w", F.col("pos") + 1)))
    alone = F.when(F.col("word").isNotNull(), pair_key(F.col("word"), F.lit(None).cast("string")))
    flat = flat.withColumn("key", F.explode(F.array(key, alone)) if singles else key)
    if (bytes_ or 0) <= broadcast_bytes:
        met = flat.join(F.broadcast(filed), "key", "left").where("words is not null or word is null")
    else:
        hits = flat.select("row", "pos", "key").join(filed, "key").drop("key")
        nothing = words.select("row", F.lit(0).alias("pos"), *(F.lit(None).cast(t).alias(c) for c, t in hits.dtypes[2:]))
        met = words.join(hits.union(nothing), "row")
    met = met.withColumn("start", F.col("pos") - F.col("before"))
    exact = F.array_join(F.slice("w", F.col("start") + 1, F.col("size")), " ") == F.col("words")
    hit = F.when(F.expr("start >= 0 and start + size <= size(w)"), exact)
    found = met.where(F.col("words").isNull() | F.coalesce(hit, F.lit(False)))
    return found.select("row", "doc_id", F.size("w").cast("long").alias("n_words"), "start", "size", "item")


def contamination(docs: DataFrame, items: DataFrame, window: int = WINDOW, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """What benchmark items left in every row of docs (doc_id, text): doc_id, n_words, n_hit, n_items, items_sha256, contaminated, hits.

    Words are compared in ASCII lower case. Null and empty texts have no words; items without words have no window,
    items of fewer words than the window are one. Rows of equal item_id are one item with all their windows; a null
    item_id counts as the empty string. Repeated documents are judged one by one. hits holds the word positions that
    windows cover, at most a document's length. An empty table on either side gives no hits.
    """
    found = window_hits(docs, items, window, broadcast_bytes)
    covered = found.withColumn("pos", F.explode_outer(F.when(F.col("item").isNotNull(), F.sequence("start", F.col("start") + F.col("size") - 1))))
    out = covered.groupBy("row", "doc_id").agg(F.max("n_words").alias("n_words"), F.collect_set("pos").alias("hits"), F.sort_array(F.collect_set("item")).alias("items"))
    n_hit = F.size("hits").cast("long")
    return out.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"), F.sort_array("hits").alias("hits"))


def decontaminate(docs: DataFrame, items: DataFrame, remove: str = "documents", window: int = WINDOW) -> DataFrame:
    """docs without contaminated documents, or (remove="spans") without the words that windows cover and the gap after each.

    Rows of one doc_id, a null one included, go together; with spans they lose what any of them has hit. Other columns stay.
    """
    if remove not in ("documents", "spans"):
        raise ValueError(f"remove is {remove!r}; it can be 'documents' or 'spans'")
    found = contamination(docs, items, window).where("contaminated").select(F.col("doc_id").alias("__id"), "hits")
    found = found.groupBy("__id").agg(F.array_distinct(F.flatten(F.collect_list("hits"))).alias("__hits"))
    same = docs["doc_id"].eqNullSafe(F.col("__id"))
    if remove == "documents":
        return docs.join(found, same, "left_anti")
    marked = docs.join(found, same, "left")
    word_chars = GAPS.replace("[", "[^", 1)
    parts = marked.withColumn("__w", F.expr(f"regexp_extract_all(text, r'{word_chars}', 0)")).withColumn("__g", F.expr(f"regexp_extract_all(text, r'{GAPS}', 0)"))
    lead = F.regexp_extract("text", f"^{GAPS}", 0)
    first = F.when(lead != "", 1).otherwise(0)
    left = F.array_except(F.sequence(F.lit(0), F.size("__w") - 1), F.col("__hits"))
    kept = F.concat(lead, F.array_join(F.transform(left, lambda p: F.concat(F.get("__w", p), F.coalesce(F.get("__g", p + first), F.lit("")))), ""))
    return parts.withColumn("text", F.when(F.col("__hits").isNull(), F.col("text")).otherwise(kept)).select(docs.columns)


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, items = table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text")
    return contamination(docs, items).drop("hits")


OP7_SQL = r"""
with dw as (
  select doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') as w
  from documents
), iw as (
  select cast(item_id as varchar) as item, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') as w
  from benchmark
), windows as (
  select distinct item, least(10, len(w)) as size, unnest(list_transform(range(1, greatest(1, len(w) - 9) + 1), lambda i: array_to_string(list_slice(w, i, i + 9), ' '))) as g
  from iw where len(w) > 0
), sizes as (select distinct size from windows),
grams as (
  select doc_id, size, unnest(range(1, len(w) - size + 2)) as s, unnest(list_transform(range(1, len(w) - size + 2), lambda i: array_to_string(list_slice(w, i, i + size - 1), ' '))) as g
  from dw, sizes where len(w) >= size
), hits as (select doc_id, s, size, item from grams join windows using (size, g)),
covered as (select doc_id, count(distinct p) as n_hit from (select doc_id, unnest(range(s, s + size)) as p from hits) group by doc_id),
found as (select doc_id, count(*) as n_items, string_agg(item, ',' order by item) as items from (select distinct doc_id, item from hits) group by doc_id)
select dw.doc_id, len(w) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items, sha256(coalesce(items, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
from dw left join covered using (doc_id) left join found using (doc_id)
"""
