"""Orders by the stationary mass of a random walk that drifts towards preferred nodes.

All classes walk together, keyed by class; a step is one join of mass with the evidenced pairs and one sum. Pairs
without evidence, where a variant counts them, enter through the class totals and never as rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefrank import prefs
from prefrank.order.agree import ranked
from prefrank.session import materialise

VARIANTS = ("evidence_maxdeg", "evidence_rownorm", "maxdeg", "rownorm")


def transitions(edges: DataFrame, counts: DataFrame) -> DataFrame:
    """(class_id, i, j, w): both directions of the evidenced pairs; w is j's advantage over i times j's tuples."""
    both = edges.select("class_id", F.col("src").alias("i"), F.col("dst").alias("j"), (1 - F.col("eff")).alias("e")).union(edges.select("class_id", F.col("dst").alias("i"), F.col("src").alias("j"), F.col("eff").alias("e")))
    sized = counts.select(F.col("sig_id").alias("j"), F.col("cnt").alias("c_j"))
    return both.join(sized, "j").select("class_id", "i", "j", "e", "c_j", (F.col("e") * F.col("c_j")).alias("w"))


def order_markov(nodes: DataFrame, edges: DataFrame, counts: DataFrame, variant: str = "evidence_maxdeg", damping: float = 0.15, max_iter: int = 200, tol: float = 1e-10, check_every: int = 2, max_nodes: int | None = 2000, no_evidence: float = 0.5) -> DataFrame:
    """(class_id, sig_id, rank, mass) for nodes (class_id, sig_id).

    maxdeg: from i to j with chance eff(j, i) c_j / N, staying put with the rest; rownorm: in proportion to eff(j, i)
    c_j. The evidence_ forms use evidenced pairs only; the others also move along pairs without evidence, at no_evidence.
    With probability damping the walk restarts anywhere, in proportion to the tuples. Classes of up to max_nodes nodes
    walk within one task each; larger ones (or all, with None) step in the cluster. Rounds end at tol or max_iter.
    """
    if variant not in VARIANTS:
        raise ValueError(f"variant is one of {VARIANTS}")
    sized = nodes.select("class_id", "sig_id").join(counts, "sig_id")
    sizes = sized.groupBy("class_id").agg(F.count("*").alias("g"))
    small = sizes.where(F.col("g") <= (max_nodes or 0)).select("class_id")
    parts = []
    if max_nodes:
        parts.append(_grouped(sized.join(small, "class_id", "left_semi"), edges.join(small, "class_id", "left_semi"), variant, damping, max_iter, tol, no_evidence))
    large = sizes.where(F.col("g") > (max_nodes or 0)).select("class_id")
    if not max_nodes or large.limit(1).count():
        parts.append(_stepped(sized.join(large, "class_id", "left_semi"), edges.join(large, "class_id", "left_semi"), counts, variant, damping, max_iter, tol, check_every, no_evidence))
    return by_mass(parts[0] if len(parts) == 1 else parts[0].union(parts[1]), counts)


def by_mass(mass: DataFrame, counts: DataFrame) -> DataFrame:
    """(class_id, sig_id, rank, mass): a signature's mass is that of all its tuples; they are ranked by what one of them has."""
    each = ranked(mass.join(counts, "sig_id"), F.desc(F.round(F.col("mass") / F.col("cnt"), 10)), "sig_id")
    return each.select("class_id", "sig_id", "rank", "mass")


def order_markov_voted(matches: DataFrame, counts: DataFrame, variant: str = "evidence_maxdeg", damping: float = 0.15, max_iter: int = 200, tol: float = 1e-10, max_nodes: int = 2000, no_evidence: float = 0.5) -> DataFrame:
    """order_markov of the nodes and effective preferences of matches (prefs.match_sides).

    A class of up to max_nodes nodes counts its votes in the task that walks it, so that its pairs never become rows;
    larger classes go through their edges.
    """
    sized = materialise(prefs.asserted(matches).join(counts, "sig_id"), "class-nodes")
    sizes = materialise(sized.groupBy("class_id").agg(F.count("*").alias("g")), "class-sizes")
    small, large = sizes.where(F.col("g") <= max_nodes).select("class_id"), sizes.where(F.col("g") > max_nodes).select("class_id")

    def run(key: tuple, nodes: pd.DataFrame, own: pd.DataFrame) -> pd.DataFrame:
        ids, cnt, eff, known = voted(nodes, own)
        return pd.DataFrame({"class_id": key[0], "sig_id": ids, "mass": walk(cnt, eff, known, variant, damping, max_iter, tol, no_evidence)})

    votes = matches.join(small, "class_id", "left_semi").select(F.col("class_id").alias("of_class"), "better", "worse", "weight", "sig_id", "side")
    # few bytes and many steps: classes are dealt by number, or they would all be put together in one task
    tasks = int(counts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    own, votes = sized.join(small, "class_id", "left_semi").repartition(tasks, "class_id"), votes.repartition(tasks, "of_class")
    mass = own.groupBy("class_id").cogroup(votes.groupBy("of_class")).applyInPandas(run, "class_id string, sig_id int, mass double")
    ranks = by_mass(mass, counts)
    if large.limit(1).count():
        rest = matches.join(large, "class_id", "left_semi")
        edges = materialise(prefs.effective_preference(rest), "edges")
        ranks = ranks.union(order_markov(prefs.asserted(rest), edges, counts, variant, damping, max_iter, tol, max_nodes=max_nodes, no_evidence=no_evidence))
    return ranks


def _stepped(sized: DataFrame, edges: DataFrame, counts: DataFrame, variant: str, damping: float, max_iter: int, tol: float, check_every: int, no_evidence: float) -> DataFrame:
    totals = sized.groupBy("class_id").agg(F.sum("cnt").alias("N"))
    arcs = transitions(edges, counts)
    dense = not variant.startswith("evidence")
    out = arcs.groupBy("class_id", "i").agg(F.sum("w").alias("out"), F.sum("c_j").alias("seen")).withColumnRenamed("i", "sig_id")
    base = sized.join(totals, "class_id").join(out, ["class_id", "sig_id"], "left").fillna(0, ["out", "seen"])
    # tuples without evidence against a node, itself left out, pull at no_evidence
    base = base.withColumn("rest", F.when(F.lit(dense), (F.col("N") - F.col("seen") - F.col("cnt")) * no_evidence).otherwise(0.0))
    if variant.endswith("maxdeg"):
        base = base.withColumn("scale", 1 / F.col("N"))
    else:
        base = base.withColumn("scale", F.when(F.col("out") + F.col("rest") > 0, 1 / (F.col("out") + F.col("rest"))).otherwise(0.0))
    base = materialise(base.withColumn("stay", 1 - (F.col("out") + F.col("rest")) * F.col("scale")), "walk-base")
    arcs = materialise(arcs, "walk-arcs")
    mass = base.select("class_id", "sig_id", (F.col("cnt") / F.col("N")).alias("mass"))
    for step in range(1, max_iter + 1):
        now = base.join(mass, ["class_id", "sig_id"]).withColumn("send", F.col("mass") * F.col("scale"))
        send = now.select("class_id", F.col("sig_id").alias("i"), "send", "cnt")
        moved = arcs.join(send, ["class_id", "i"])
        got = moved.groupBy("class_id", F.col("j").alias("sig_id")).agg(F.sum(F.col("send") * F.col("w")).alias("got"), F.sum("send").alias("known"))
        pool = send.groupBy("class_id").agg(F.sum("send").alias("pool"))
        joined = now.join(got, ["class_id", "sig_id"], "left").join(pool, "class_id").fillna(0.0, ["got", "known"])
        free = F.when(F.lit(dense), (F.col("pool") - F.col("known") - F.col("send")) * F.col("cnt") * no_evidence).otherwise(0.0)
        fresh = damping * F.col("cnt") / F.col("N") + (1 - damping) * (F.col("mass") * F.col("stay") + F.col("got") + free)
        after = joined.select("class_id", "sig_id", fresh.alias("mass"), F.abs(fresh - F.col("mass")).alias("moved"))
        if step % check_every == 0 or step == max_iter:
            after = materialise(after, "walk")
            if (after.agg(F.max("moved")).first()[0] or 0.0) < tol:
                return after.select("class_id", "sig_id", "mass")
        mass = after.select("class_id", "sig_id", "mass")
    return mass


def walk(cnt: np.ndarray, eff: np.ndarray, known: np.ndarray, variant: str, damping: float, max_iter: int, tol: float, no_evidence: float = 0.5) -> np.ndarray:
    """The same on dense matrices: eff[i, j] is i's share against j where known."""
    toward = np.where(known, eff.T, 0.0 if variant.startswith("evidence") else no_evidence) * cnt[None, :]
    np.fill_diagonal(toward, 0.0)
    total = toward.sum(1)
    scale = np.full(len(cnt), 1 / cnt.sum()) if variant.endswith("maxdeg") else np.where(total > 0, 1 / np.where(total > 0, total, 1), 0.0)
    step = toward * scale[:, None]
    stay = 1 - total * scale
    start = cnt / cnt.sum()
    mass = start
    for _ in range(max_iter):
        after = damping * start + (1 - damping) * (mass * stay + mass @ step)
        if np.abs(after - mass).max() < tol:
            return after
        mass = after
    return mass


def dense(nodes: pd.DataFrame, edges: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(ids, counts, eff, known) of one class, as matrices."""
    ids = np.sort(nodes["sig_id"].to_numpy())
    cnt = nodes.set_index("sig_id")["cnt"].reindex(ids).to_numpy(float)
    eff, known = np.full((len(ids), len(ids)), 0.5), np.zeros((len(ids), len(ids)), bool)
    if len(edges):
        s, d = np.searchsorted(ids, edges["src"].to_numpy()), np.searchsorted(ids, edges["dst"].to_numpy())
        eff[s, d], eff[d, s] = edges["eff"], 1 - edges["eff"]
        known[s, d] = known[d, s] = True
    return ids, cnt, eff, known


def voted(nodes: pd.DataFrame, matches: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The same from matches: prefs.effective_preference of one class, as matrices."""
    ids = np.sort(nodes["sig_id"].to_numpy())
    cnt = nodes.set_index("sig_id")["cnt"].reindex(ids).to_numpy(float)
    votes = np.zeros((len(ids), len(ids)))
    for (_, _, weight), own in matches.groupby(["better", "worse", "weight"]):
        at, up = np.searchsorted(ids, own["sig_id"].to_numpy()), (own["side"] == "better").to_numpy()
        votes[np.ix_(at[up], at[~up])] += weight
    np.fill_diagonal(votes, 0.0)
    every = votes + votes.T
    known = every > 0
    ahead = np.triu(np.divide(votes, every, out=np.full_like(votes, 0.5), where=known), 1)
    return ids, cnt, ahead + np.tril(1 - ahead.T, -1) + 0.5 * np.eye(len(ids)), known


def _grouped(sized: DataFrame, edges: DataFrame, variant: str, damping: float, max_iter: int, tol: float, no_evidence: float) -> DataFrame:
    def run(key: tuple, nodes: pd.DataFrame, own: pd.DataFrame) -> pd.DataFrame:
        if not len(nodes):
            return pd.DataFrame({"class_id": pd.Series(dtype="object"), "sig_id": pd.Series(dtype="int32"), "mass": pd.Series(dtype="float64")})
        ids, cnt, eff, known = dense(nodes, own)
        return pd.DataFrame({"class_id": key[0], "sig_id": ids, "mass": walk(cnt, eff, known, variant, damping, max_iter, tol, no_evidence)})

    cols = edges.select(F.col("class_id").alias("of_class"), "src", "dst", "eff")
    return sized.groupBy("class_id").cogroup(cols.groupBy("of_class")).applyInPandas(run, "class_id string, sig_id int, mass double")
