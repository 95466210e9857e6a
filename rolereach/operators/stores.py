"""The two parties and what passes between them (X6, D23): a provider, and domains that show only what they must."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.functions.ids import role_domain
from rolereach.operators.exposed import exposed_roles, minimal_exposed_graph
from rolereach.operators.relations import meet, minus, nodes_of, union
from rolereach.operators.static import compose_exposed_closure, static_closure
from rolereach.sources.shared import rows_of, settled, small


@dataclass
class CallLog:
    """How often each core method ran."""

    inserts: int = 0
    deletes: int = 0
    rows_sent: int = 0
    notes: list[str] = field(default_factory=list)
    #: Rows (kept, dropped) of the last privilege update's merges, for the other party.
    merges: DataFrame | None = None

    @property
    def calls(self) -> int:
        return self.inserts + self.deletes


def lacking(some: DataFrame, stored: DataFrame) -> DataFrame:
    """The pairs of a small relation that a stored one lacks; the stored one is filtered in place while they are few."""
    some = settled(some.select("src", "dst"))
    return minus(some, meet(stored.select("src", "dst"), small(some)))


@dataclass
class Message:
    """What a domain ships to the provider: arcs and closure pairs below one of its roles."""

    arcs: DataFrame
    pairs: DataFrame


@dataclass
class DomainStore:
    """One or more domains: their arcs and closure, and a mirror of the arcs already shipped."""

    arcs: DataFrame
    closure: DataFrame
    shipped: DataFrame
    shipped_pairs: DataFrame

    def message_below(self, src: int, dst: int) -> Message:
        """The domain's side of K1: what the provider lacks at or below ``dst``, and the pairs that the arc makes."""
        spark = self.arcs.sparkSession
        reached = self.closure.filter(F.col("src") == dst)
        own = settled(reached.select(F.col("dst").alias("id")).unionByName(spark.createDataFrame([(dst,)], "id long")))
        at = small(own.select(F.col("id").alias("src")), rows_of(own))
        cross = spark.createDataFrame([(src, dst)], "src long, dst long")
        arcs = lacking(self.arcs.join(at, "src", "left_semi"), self.shipped)
        inner = lacking(self.closure.join(at, "src", "left_semi"), self.shipped_pairs)
        all_below = own.select(F.lit(src).cast("long").alias("src"), F.col("id").alias("dst"))
        return Message(cross.unionByName(arcs), all_below.unionByName(inner))


@dataclass
class ProviderStore:
    """The service graph, the minimal exposed graph and its closure. It never holds a hidden role."""

    service_nodes: DataFrame
    arcs: DataFrame
    closure: DataFrame
    declared: DataFrame | None = None
    #: The service graph as declared, with the arcs that the minimal graph leaves out as redundant.
    service: DataFrame | None = None
    #: Domain numbers of the service; several providers are one service graph as long as it has no cycle.
    providers: tuple[int, ...] = (0,)

    def is_service(self, column: str):
        return role_domain(column).isin(*self.providers)

    def graph(self) -> DataFrame:
        """All arcs in force: the minimal graph and what it leaves out of the service graph."""
        return self.arcs if self.service is None else union(self.arcs, self.service)

    def nodes(self) -> DataFrame:
        return self.service_nodes.unionByName(nodes_of(self.arcs)).distinct()


def build_stores(service: DataFrame, domain: DataFrame, cross: DataFrame, service_nodes: DataFrame | None = None, settle: bool = True, providers: tuple[int, ...] = (0,), closures: tuple[DataFrame, DataFrame] | None = None) -> tuple[ProviderStore, DomainStore]:
    """Load both parties: static closures of their own graphs where none are given, and the exposed closure by two joins."""
    keep = settled if settle else (lambda df: df)
    service, domain, cross = keep(service), keep(domain), keep(cross)
    t0, ti = (static_closure(service), static_closure(domain)) if closures is None else map(settled, closures)
    closure = keep(compose_exposed_closure(t0, cross, ti))
    seen = exposed_roles(cross, ti).select(F.col("id").alias("src"))
    shipped = keep(domain.join(seen, "src", "left_semi").select("src", "dst"))
    shipped_pairs = keep(ti.join(seen, "src", "left_semi").select("src", "dst"))
    arcs = keep(minimal_exposed_graph(service, cross, domain, ti, closure, t0))
    nodes = nodes_of(service).unionByName(cross.select(F.col("src").alias("id"))).distinct() if service_nodes is None else service_nodes
    return ProviderStore(nodes, arcs, closure, cross, service, providers), DomainStore(domain, ti, shipped, shipped_pairs)
