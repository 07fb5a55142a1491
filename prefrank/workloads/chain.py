"""From a catalog to stored orders and ranked answers, one step a function."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property, partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefrank import catalogs, mine, prefs
from prefrank.cluster.distance import block_matrix, pack_orders
from prefrank.cluster.farthest import cluster_farthest_first
from prefrank.cluster.refine import assign
from prefrank.cluster.reverse_greedy import cluster_reverse_greedy
from prefrank.order.markov import order_markov, order_markov_voted
from prefrank.order.potential import order_potential
from prefrank.order.random_flip import order_random_flip
from prefrank.query.topk import Lists, lists_for, topk_scan
from prefrank.session import is_there, materialise, shared_dir
from prefrank.store import OrderStore, kept_tuples

#: "walk" takes a fixed number of steps, so that other engines can follow it; "markov" goes on until it has settled.
METHODS: dict[str, Callable[..., DataFrame]] = {"random_flip": order_random_flip, "walk": partial(order_markov, max_iter=30, tol=0.0), "markov": order_markov, "potential": order_potential}
_shared: dict[tuple, Chain] = {}


@dataclass
class Chain:
    """Lazily computed steps for one catalog; what is read more than once is written once."""

    spark: SparkSession
    sf_dir: str
    spec: catalogs.CatalogSpec = catalogs.DOCUMENTS
    attrs: tuple[str, ...] | None = None
    max_context: int = 1
    method: str = "walk"
    pairs: str = "any"

    @classmethod
    def shared(cls, spark: SparkSession, sf_dir: str, *args, **kwargs) -> Chain:
        """The chain that earlier calls with these arguments have built in this application: the offline work is done once.

        Its tables lie in the shared folder; where that has gone, they are built anew.
        """
        key = (spark.sparkContext.applicationId, shared_dir(spark), sf_dir, args, tuple(sorted(kwargs.items())))
        chain = _shared.get(key)
        if chain is None or not all(is_there(spark, path) for path in chain.written):
            chain = _shared[key] = cls(spark, sf_dir, *args, **kwargs)
        return chain

    @property
    def written(self) -> list[str]:
        """Where the store is, once it is built."""
        return [self.store.path] if "store" in self.__dict__ else []

    @property
    def attributes(self) -> tuple[str, ...]:
        return self.attrs or self.spec.attributes

    @cached_property
    def relation(self) -> DataFrame:
        return catalogs.catalog(self.spark, self.sf_dir, self.spec).select("tid", *self.attributes)

    @cached_property
    def n(self) -> int:
        return int(self.sigs.agg(F.sum("cnt")).first()[0] or 0)

    @cached_property
    def rules(self) -> DataFrame:
        support = mine.support_threshold(self.n)
        return mine.rule_confidence(mine.itemset_counts(self.sigs, self.attributes, self.max_context + 1, support, "cnt"), self.max_context)

    @cached_property
    def preferences(self) -> DataFrame:
        return materialise(mine.mine_preferences(self.rules, pairs=self.pairs), "preferences")

    @cached_property
    def sigs(self) -> DataFrame:
        return materialise(prefs.signatures(self.relation, self.attributes), "signatures")

    @cached_property
    def counts(self) -> DataFrame:
        return self.sigs.select("sig_id", "cnt")

    @cached_property
    def tuples(self) -> DataFrame:
        return kept_tuples(prefs.signature_of_tuples(self.relation, self.sigs, self.attributes))

    @cached_property
    def matches(self) -> DataFrame:
        return materialise(prefs.match_sides(self.sigs, self.preferences, self.attributes), "matches")

    @cached_property
    def nodes(self) -> DataFrame:
        return prefs.asserted(self.matches)

    @cached_property
    def edges(self) -> DataFrame:
        return materialise(prefs.effective_preference(self.matches), "edges")

    @cached_property
    def orders(self) -> DataFrame:
        made = order_markov_voted(self.matches, self.counts) if self.method == "markov" else METHODS[self.method](self.nodes, self.edges, self.counts)
        return materialise(made.select("class_id", "sig_id", "rank"), "orders")

    @cached_property
    def store(self) -> OrderStore:
        return OrderStore.build(self.orders, self.sigs)

    @property
    def mixed(self) -> DataFrame:
        """Every signature in every order; only packed orders keep it."""
        return self.store.dense(self.sigs)

    @cached_property
    def packed(self) -> DataFrame:
        return materialise(pack_orders(self.mixed), "packed")

    @cached_property
    def distances(self) -> DataFrame:
        return materialise(block_matrix(self.packed), "distances")

    @property
    def names(self) -> list[str]:
        """The classes' names; as many as classes were mined."""
        return self.store.names

    def representatives(self, count: int, how: str = "farthest") -> list[str]:
        if how == "farthest":
            return cluster_farthest_first(self.packed, count)
        return cluster_reverse_greedy(self.distances, self.names, count)

    def assignment(self, count: int, how: str = "farthest") -> DataFrame:
        kept = self.__dict__.setdefault("assignments", {})
        if (count, how) not in kept:
            kept[count, how] = materialise(assign(self.packed, self.representatives(count, how)), "assignment")
        return kept[count, how]

    def lists(self, query: dict[str, str], assignment: DataFrame) -> Lists:
        return lists_for(query, assignment)

    def all_lists(self, query: dict[str, str]) -> Lists:
        """Every order for itself: no compression."""
        return lists_for(query, self.store.buckets.select("order_id", F.col("order_id").alias("rep_id")))

    def answer(self, query: dict[str, str], assignment: DataFrame, k: int) -> DataFrame:
        return topk_scan(self.store, self.sigs, self.tuples, query, self.lists(query, assignment), k)
