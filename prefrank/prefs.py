"""The preference model: statements, classes, signatures, votes and effective preferences.

A class is named by its context, the sorted attribute=value items joined by "&" (the empty string: no condition).
Tuples with equal values on the attributes in play share a signature, and everything offline works on signatures.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank.session import materialise

SALTS = 4  # over which the better side of a statement is dealt


def pair_dictionary(r: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    """(pair_id, attr, val): the active domain's attribute-value pairs in a fixed order."""
    pairs = r.unpivot([], list(attrs), "attr", "val").where("val is not null").distinct()
    return pairs.select((F.row_number().over(W.orderBy("attr", "val"))).alias("pair_id"), "attr", "val")


def items_of(r: DataFrame, key: str, attrs: tuple[str, ...]) -> DataFrame:
    return r.unpivot([key], list(attrs), "attr", "val").where("val is not null").select(key, F.concat_ws("=", "attr", "val").alias("item"))


def encode_contexts(contexts: DataFrame, dictionary: DataFrame) -> DataFrame:
    """(class_id, ids): contexts as sorted lists of pair ids; a pair outside the dictionary is left out."""
    flat = contexts.select("class_id", F.explode(F.split("class_id", "&")).alias("item"))
    known = dictionary.select(F.concat_ws("=", "attr", "val").alias("item"), "pair_id")
    return flat.join(known, "item").groupBy("class_id").agg(F.sort_array(F.collect_set("pair_id")).alias("ids"))


def encode_query(query: dict[str, str], dictionary: DataFrame) -> DataFrame:
    """(ids): a conjunction as the sorted list of its pair ids; a pair outside the dictionary is left out."""
    known = dictionary.select(F.concat_ws("=", "attr", "val").alias("item"), "pair_id")
    return known.where(F.col("item").isin([f"{a}={v}" for a, v in query.items()])).agg(F.sort_array(F.collect_set("pair_id")).alias("ids"))


def load_preferences(raw: DataFrame, dedupe_sources: bool = True) -> DataFrame:
    """(class_id, better, worse, weight) from (context array<string>, better, worse, source): contexts are put in
    canonical form; a source that repeats a statement counts once unless told otherwise."""
    canonical = raw.select(F.array_join(F.array_sort(F.array_distinct("context")), "&").alias("class_id"), "better", "worse", "source")
    if dedupe_sources:
        canonical = canonical.dropDuplicates(["class_id", "better", "worse", "source"])
    return canonical.groupBy("class_id", "better", "worse").agg(F.count("*").cast("double").alias("weight"))


def preference_classes(prefs: DataFrame) -> DataFrame:
    return prefs.groupBy("class_id").agg(F.count("*").alias("n_prefs"), F.sum("weight").alias("votes"))


def signatures(r: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    """(sig_id, attributes, cnt): distinct value combinations with their tuples counted; the only shuffle of the size of r.

    sig_id numbers them in the order of their values, which the product of the domains bounds, whatever the table.
    """
    groups = r.groupBy(*attrs).agg(F.count("*").alias("cnt"))
    return groups.withColumn("sig_id", F.row_number().over(W.orderBy(*attrs)))


def signature_of_tuples(r: DataFrame, sigs: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    """(tid, sig_id, twin): twin counts the tuples of a signature from 0 in the order of tid.

    Signatures are few and grow large, so their tuples are counted within ranges of tid, and the ranges before add
    their totals: no task sees more than its range. To be stored once (store.write_tuples); queries read it.
    """
    on = [r[a].eqNullSafe(sigs[a]) for a in attrs]
    ranged = r.join(sigs, on).select("tid", "sig_id").repartitionByRange("tid").withColumn("part", F.spark_partition_id())
    ranged = materialise(ranged, "ranged")
    before = W.partitionBy("sig_id").orderBy("part").rowsBetween(W.unboundedPreceding, -1)
    totals = ranged.groupBy("sig_id", "part").agg(F.count("*").alias("n"))
    totals = totals.select("sig_id", "part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    inside = F.row_number().over(W.partitionBy("sig_id", "part").orderBy("tid")) - 1
    return ranged.withColumn("inside", inside).join(totals, ["sig_id", "part"]).select("tid", "sig_id", (F.col("before") + F.col("inside")).alias("twin"))


def class_members(sigs: DataFrame, classes: DataFrame, attrs: tuple[str, ...], scope: str = "context") -> DataFrame:
    """(class_id, sig_id): the signatures a class speaks about: those that satisfy its context, or all (scope "any")."""
    if scope == "any":
        return classes.select("class_id").distinct().crossJoin(sigs.select("sig_id"))
    wanted = classes.select("class_id").distinct().withColumn("items", F.filter(F.split("class_id", "&"), lambda x: x != ""))
    free = wanted.where("size(items) = 0").select("class_id").crossJoin(sigs.select("sig_id"))
    flat = wanted.select("class_id", F.size("items").alias("n"), F.explode("items").alias("item"))
    held = flat.join(items_of(sigs, "sig_id", attrs), "item").groupBy("class_id", "sig_id", "n").agg(F.count("*").alias("c"))
    return held.where("c = n").select("class_id", "sig_id").union(free)


def match_sides(sigs: DataFrame, prefs: DataFrame, attrs: tuple[str, ...], scope: str = "context") -> DataFrame:
    """(class_id, better, worse, weight, sig_id, side): the signatures on either side of each statement."""
    members = class_members(sigs, prefs, attrs, scope)
    carried = members.join(items_of(sigs, "sig_id", attrs), "sig_id")
    sides = prefs.select("*", F.explode(F.map_from_arrays(F.array(F.lit("better"), F.lit("worse")), F.array("better", "worse"))).alias("side", "item"))
    return sides.join(carried, ["class_id", "item"]).select("class_id", "better", "worse", "weight", "sig_id", "side")


def effective_preference(matches: DataFrame) -> DataFrame:
    """(class_id, src, dst, fwd, back, eff, tied), src < dst: pooled votes for src over dst, and their share.

    Only pairs with evidence have a row; what all others count is up to the sums over them (agree and the walks take
    no_evidence). A tie of votes stays a row, at one half, and is flagged. A tuple on both sides of a statement makes no
    pair with itself. The two sides of one statement meet in full, signature by signature; the product of the domains
    bounds that, and rows are dealt by statement and signature, so that a broad statement is not one task's.
    """
    key = ["class_id", "better", "worse", "weight"]
    up = matches.where("side = 'better'").select(*key, F.col("sig_id").alias("w"))
    down = matches.where("side = 'worse'").select(*key, F.col("sig_id").alias("l"))
    salt = F.pmod(F.xxhash64("w"), F.lit(SALTS)).alias("salt")
    votes = up.select("*", salt).join(down.select("*", F.explode(F.array(*(F.lit(x).cast("long") for x in range(SALTS)))).alias("salt")), [*key, "salt"]).where("w != l")
    pairs = votes.select("class_id", F.least("w", "l").alias("src"), F.greatest("w", "l").alias("dst"), F.when(F.col("w") < F.col("l"), F.col("weight")).otherwise(0.0).alias("f"), F.when(F.col("w") > F.col("l"), F.col("weight")).otherwise(0.0).alias("b"))
    edges = pairs.groupBy("class_id", "src", "dst").agg(F.sum("f").alias("fwd"), F.sum("b").alias("back"))
    return edges.withColumns({"eff": F.col("fwd") / (F.col("fwd") + F.col("back")), "tied": F.col("fwd") == F.col("back")})


def effective_preference_tuples(r: DataFrame, prefs: DataFrame, attrs: tuple[str, ...], digits: int | None = None) -> DataFrame:
    """The same over tuples (tid for sig_id), src < dst: every pair of tuples with evidence is a row.

    Votes are counted, and shares worked out and rounded to digits, once a pair of signatures and then given to each pair of
    their tuples. Twins have evidence where a statement has their signature on both sides: as many votes either way.
    """
    sigs = materialise(signatures(r.select("tid", *attrs), attrs), "tuple-sigs")
    matches = materialise(match_sides(sigs, prefs, attrs), "tuple-matches")
    key = ["class_id", "better", "worse", "weight", "sig_id"]
    twice = matches.where("side = 'better'").select(key).join(matches.where("side = 'worse'").select(key), key)
    twins = twice.groupBy("class_id", "sig_id").agg(F.sum("weight").alias("fwd")).select("class_id", F.col("sig_id").alias("src"), F.col("sig_id").alias("dst"), "fwd", F.col("fwd").alias("back"))
    voted = effective_preference(matches).select("class_id", "src", "dst", "fwd", "back").union(twins)
    share = lambda x: F.round(F.col(x) / (F.col("fwd") + F.col("back")), digits) if digits is not None else F.col(x) / (F.col("fwd") + F.col("back"))
    voted = materialise(voted.withColumns({"ahead": share("fwd"), "behind": share("back")}), "tuple-votes")
    tuples = materialise(r.join(sigs, [r[a].eqNullSafe(sigs[a]) for a in attrs]).select("tid", "sig_id"), "tuple-ids")
    far = tuples.select(F.col("sig_id").alias("dst"), F.col("tid").alias("v"))
    pairs = dealt_evenly(voted, sigs).join(tuples.select(F.col("sig_id").alias("src"), F.col("tid").alias("u")), "src").join(far, "dst").where("src != dst or u < v")
    up = F.col("u") < F.col("v")
    named = pairs.select("class_id", F.least("u", "v").alias("src"), F.greatest("u", "v").alias("dst"), F.when(up, F.col("fwd")).otherwise(F.col("back")).alias("fwd"), F.when(up, F.col("back")).otherwise(F.col("fwd")).alias("back"), F.when(up, F.col("ahead")).otherwise(F.col("behind")).alias("eff"))
    return named.withColumn("tied", F.col("fwd") == F.col("back"))


def dealt_evenly(voted: DataFrame, sigs: DataFrame, each: int = 500_000) -> DataFrame:
    """voted (src, dst, ...) over as many tasks as their pairs of tuples fill, `each` to a task."""
    size = lambda end: sigs.select(F.col("sig_id").alias(end), F.col("cnt").alias(f"n_{end}"))
    pairs = voted.join(size("src"), "src").join(size("dst"), "dst").agg(F.sum(F.col("n_src") * F.col("n_dst"))).first()[0] or 0
    return voted.repartition(int(pairs // each) + 1, "class_id", "src", "dst")


def asserted(matches: DataFrame) -> DataFrame:
    return matches.select("class_id", "sig_id").distinct()


def indifferent(matches: DataFrame, sigs: DataFrame) -> DataFrame:
    every = matches.select("class_id").distinct().crossJoin(sigs.select("sig_id"))
    return every.join(asserted(matches), ["class_id", "sig_id"], "left_anti")


def conflict_pairs(edges: DataFrame) -> DataFrame:
    """Pairs with votes both ways."""
    return edges.where("fwd > 0 and back > 0")


def preference_cycles(prefs: DataFrame) -> DataFrame:
    """(class_id, a, b, c): statements that form a cycle of three values, named from the smallest."""
    s = prefs.select("class_id", "better", "worse").distinct()
    one, two, three = s.toDF("class_id", "a", "b"), s.toDF("class_id", "b", "c"), s.toDF("class_id", "c", "a")
    return one.join(two, ["class_id", "b"]).join(three, ["class_id", "c", "a"]).where("a < b and a < c").select("class_id", "a", "b", "c")


def cosine(shared: Column, n_query: Column, n_context: Column) -> Column:
    """Similarity of two conjunctions as 0/1 vectors; 0 for an empty one."""
    return F.when((n_query > 0) & (n_context > 0), shared / F.sqrt(n_query * n_context)).otherwise(0.0)


def context_similarity(query: dict[str, str] | list[str], contexts: DataFrame) -> DataFrame:
    """(class_id, sim) of contexts (class_id) with a conjunctive query."""
    items = sorted(f"{a}={v}" for a, v in query.items()) if isinstance(query, dict) else sorted(set(query))
    q = F.array(*(F.lit(x) for x in items)).cast("array<string>")
    own = F.filter(F.split("class_id", "&"), lambda x: x != "")
    return contexts.select("class_id", cosine(F.size(F.array_intersect(own, q)), F.lit(len(items)), F.size(own)).alias("sim"))


def group_similarity(sims: DataFrame, assignment: DataFrame) -> DataFrame:
    """(rep_id, sim): a representative's weight is the sum over the contexts it stands for."""
    return assignment.join(sims, assignment.order_id == sims.class_id).groupBy("rep_id").agg(F.sum("sim").alias("sim"))
