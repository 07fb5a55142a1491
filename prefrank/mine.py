"""Preferences mined from association rules: frequencies of value sets, confidences, comparisons."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def itemset_counts(r: DataFrame, attrs: tuple[str, ...], max_len: int, min_support: int = 1, cnt: str | None = None) -> DataFrame:
    """(items, freq): how many tuples carry each set of at most max_len attribute=value items; exact, one shuffle.

    items is sorted. A null value is outside the domain, so sets with one are no itemsets. With cnt a row of r stands for
    that many tuples.
    """
    attrs = tuple(sorted(attrs))
    sets = [list(c) for n in range(1, max_len + 1) for c in combinations(attrs, n)]
    grouped = r.groupingSets([[F.col(a) for a in s] for s in sets], *[F.col(a) for a in attrs]).agg((F.sum(cnt) if cnt else F.count("*")).alias("freq"), *(F.grouping(a).alias(f"__{a}") for a in attrs))
    whole = [F.when((F.col(f"__{a}") == 0) & F.col(a).isNull(), 1).otherwise(0) for a in attrs]
    kept = grouped.where(sum(whole[1:], whole[0]) == 0).where(F.col("freq") >= min_support)
    items = F.array_compact(F.array(*(F.when(F.col(f"__{a}") == 0, F.concat(F.lit(f"{a}="), F.col(a))) for a in attrs)))
    return kept.select(items.alias("items"), "freq")


def support_threshold(n: int) -> int:
    return max(5, n // 200)


def rule_confidence(itemsets: DataFrame, max_context: int) -> DataFrame:
    """(context, item, fr_x, fr_xa, conf) of every rule context -> item whose sets are both in itemsets."""
    larger = itemsets.where(F.size("items").between(2, max_context + 1))
    rules = larger.select(F.col("items").alias("all"), F.col("freq").alias("fr_xa"), F.explode("items").alias("item"))
    rules = rules.select(F.array_remove("all", F.col("item")).alias("items"), "item", "fr_xa")
    joined = rules.join(itemsets.select("items", F.col("freq").alias("fr_x")), "items")
    return joined.select(F.array_join("items", "&").alias("context"), "item", "fr_x", "fr_xa", (F.col("fr_xa") / F.col("fr_x")).alias("conf"))


def mine_preferences(rules: DataFrame, min_conf: float = 0.2, mode: str = "both", pairs: str = "any") -> DataFrame:
    """(class_id, better, worse, weight): a beats b under X if conf(X -> a) > conf(X -> b).

    mode: whether both rules must reach min_conf or only the better one; pairs: whether the two items may be of
    different attributes.
    """
    if mode not in ("both", "better") or pairs not in ("any", "same"):
        raise ValueError("mode is 'both' or 'better', pairs is 'any' or 'same'")
    better = rules.where(F.col("conf") >= min_conf).select("context", F.col("item").alias("better"), F.col("conf").alias("c1"))
    worse = (rules.where(F.col("conf") >= min_conf) if mode == "both" else rules).select("context", F.col("item").alias("worse"), F.col("conf").alias("c2"))
    found = better.join(worse, "context").where("c1 > c2")
    if pairs == "same":
        found = found.where("split(better, '=')[0] = split(worse, '=')[0]")
    return found.select(F.col("context").alias("class_id"), "better", "worse", F.lit(1.0).alias("weight"))


def mined(r: DataFrame, attrs: tuple[str, ...], max_context: int = 1, min_conf: float = 0.2, min_support: int | None = None, mode: str = "both", pairs: str = "any") -> DataFrame:
    support = support_threshold(r.count()) if min_support is None else min_support
    return mine_preferences(rule_confidence(itemset_counts(r, attrs, max_context + 1, support), max_context), min_conf, mode, pairs)
