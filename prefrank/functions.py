"""Functions for SQL callers: similarities and distances as SQL expressions, and table functions."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from prefrank.store import OrderStore

#: Bodies are SQL, so calls are inlined into the plan and no Python runs.
SQL_FUNCTIONS = {
    "pref_cosine(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE": "CASE WHEN size(a) > 0 AND size(b) > 0 THEN size(array_intersect(a, b)) / sqrt(size(array_distinct(a)) * size(array_distinct(b))) ELSE 0D END",
    "pref_jaccard(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE": "CASE WHEN size(a) + size(b) = 0 THEN 1D ELSE size(array_intersect(a, b)) / size(array_union(a, b)) END",
    "pref_footrule(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BIGINT": "aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0L, (s, x) -> s + x)",
    "pref_score(n BIGINT, pos2 BIGINT) RETURNS DOUBLE": "(2 * n - pos2 + 2) / 2",
}


def register(spark: SparkSession) -> None:
    """Makes the functions and table functions known to the session's SQL."""
    for head, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udtf.register("explode_pairs", ExplodePairs)


@udtf(returnType="attr string, val string")
class ExplodePairs:
    """The attribute-value pairs of a row given as a map; nulls are outside every domain."""

    def eval(self, row: dict) -> Iterator[tuple[str, str]]:
        for attr, value in sorted((row or {}).items()):
            if value is not None:
                yield attr, value


#: The whole way from stored orders to an answer as one SQL table function: items are "attribute=value" texts.
RANKED_TOPK = """
CREATE OR REPLACE TEMPORARY FUNCTION ranked_topk(items ARRAY<STRING>, k INT) RETURNS TABLE (rank INT, tid {tid}, score DOUBLE) RETURN
WITH each AS (
  SELECT rep_id, CASE WHEN size(own) > 0 AND size(items) > 0 THEN size(array_intersect(own, items)) / sqrt(size(own) * size(array_distinct(items))) ELSE 0D END AS sim
  FROM (SELECT rep_id, filter(split(order_id, '&'), x -> x != '') AS own FROM prefrank_assignment)
), sims AS (SELECT rep_id AS order_id, sum(sim) AS w FROM each GROUP BY rep_id),
lists AS (SELECT s.order_id, s.w, b.bucket2 FROM sims s JOIN prefrank_buckets b ON b.order_id = s.order_id WHERE s.w > 0),
chosen AS (SELECT sig_id FROM prefrank_held WHERE size(array_except(items, held)) = 0),
gains AS (SELECT h.sig_id, sum(l.w * (l.bucket2 - h.pos2) / 2) AS gain, sum(l.w) AS step FROM prefrank_heads h JOIN lists l ON l.order_id = h.order_id GROUP BY h.sig_id),
scored AS (
  SELECT c.sig_id, (SELECT coalesce(sum(w * (2 * n - bucket2 + 2) / 2), 0D) FROM lists CROSS JOIN prefrank_size) + coalesce(g.gain, 0D) AS base, coalesce(g.step, 0D) AS step
  FROM chosen c LEFT JOIN gains g ON g.sig_id = c.sig_id
), placed AS (
  SELECT t.tid, round(s.base - t.twin * s.step, 6) AS score FROM prefrank_tuples t JOIN scored s ON s.sig_id = t.sig_id WHERE t.twin < k
), numbered AS (SELECT row_number() OVER (ORDER BY score DESC, tid) AS rank, tid, score FROM placed)
SELECT rank, tid, score FROM numbered WHERE rank <= k
"""


def register_ranking(spark: SparkSession, store: OrderStore, sigs: DataFrame, tuples: DataFrame, assignment: DataFrame) -> None:
    """Makes ranked_topk(items, k) known to the session's SQL, over these stored orders and representatives."""
    attrs = [c for c in sigs.columns if c not in ("sig_id", "cnt")]
    held = sigs.select("sig_id", F.array_compact(F.array(*(F.concat(F.lit(f"{a}="), F.col(a)) for a in attrs))).alias("held"))
    for name, df in (("assignment", assignment), ("buckets", store.buckets), ("heads", store.heads), ("held", held), ("tuples", tuples), ("size", spark.createDataFrame([(store.n,)], "n long"))):
        df.createOrReplaceTempView(f"prefrank_{name}")
    spark.sql(RANKED_TOPK.format(tid=dict(tuples.dtypes)["tid"]))
