"""Which graph the provider sees."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolereach.functions.ids import role_domain
from rolereach.operators.crossbits import cross_bits
from rolereach.operators.minimal import reduce_graph
from rolereach.operators.relations import below, nodes_of, self_pairs, union
from rolereach.operators.static import exposed_inner


def global_graph(service: DataFrame, domain: DataFrame, cross: DataFrame) -> DataFrame:
    """Everything; a view for comparison only."""
    return union(service, domain, cross)


def exposed_roles(cross: DataFrame, domain_closure: DataFrame) -> DataFrame:
    """Domain roles at or below the head of a cross arc."""
    return below(domain_closure, cross.select(F.col("dst").alias("id")).distinct())


def exposed_graph(service: DataFrame, cross: DataFrame, domain: DataFrame, domain_closure: DataFrame) -> DataFrame:
    """The service graph, the cross arcs, and domain arcs that leave exposed roles."""
    seen = exposed_roles(cross, domain_closure).select(F.col("id").alias("src"))
    return union(service, cross, domain.join(seen, "src", "left_semi"))


def minimal_exposed_graph(service: DataFrame, cross: DataFrame, domain: DataFrame, domain_closure: DataFrame, closure: DataFrame, service_closure: DataFrame | None = None) -> DataFrame:
    """X2 without redundant arcs; ``closure`` is that of the exposed graph.

    With the service's own closure, bits tell the redundant cross arcs within their bounds; service and domain arcs
    are led around by arcs of their own side only.
    """
    bits = None if service_closure is None else cross_bits(service_closure, cross, exposed_inner(cross, domain_closure))
    if bits is None:
        return reduce_graph(exposed_graph(service, cross, domain, domain_closure), closure)
    seen = exposed_roles(cross, domain_closure).select(F.col("id").alias("src"))
    own = reduce_graph(service, service_closure).unionByName(reduce_graph(domain.join(seen, "src", "left_semi"), domain_closure))
    return own.distinct().unionByName(bits.needed())


def hidden_roles(domain: DataFrame, cross: DataFrame, domain_closure: DataFrame) -> DataFrame:
    """Domain roles that the provider never learns of."""
    return nodes_of(domain).join(exposed_roles(cross, domain_closure), "id", "left_anti")


def exposure_stats(**graphs: tuple[DataFrame, DataFrame]) -> DataFrame:
    """Rows (graph, nodes, arcs, closure_pairs) for named (arcs, closure)."""
    out = None
    for name, (arcs, closure) in graphs.items():
        row = nodes_of(arcs).agg(F.count("*").alias("nodes")).crossJoin(arcs.agg(F.count("*").alias("arcs"))).crossJoin(closure.agg(F.count("*").alias("closure_pairs")))
        row = row.select(F.lit(name).alias("graph"), "nodes", "arcs", "closure_pairs")
        out = row if out is None else out.unionByName(row)
    return out


def hiding_score(domain_closure: DataFrame, candidates: DataFrame) -> DataFrame:
    """Rows (id, exposes): how many roles a cross arc to each candidate would show; the fewer the better."""
    reach = domain_closure.join(candidates.select(F.col("id").alias("src")), "src", "left_semi").groupBy("src").agg(F.count("*").alias("n"))
    return candidates.select("id").join(reach, F.col("id") == F.col("src"), "left").select("id", (F.coalesce("n", F.lit(0)) + 1).alias("exposes"))


def cross_arcs_of(cross: DataFrame, domain: int) -> DataFrame:
    """Cross arcs into one domain."""
    return cross.filter(role_domain("dst") == domain).select("src", "dst")


def cross_heads_of(cross: DataFrame, domain: int) -> DataFrame:
    return cross_arcs_of(cross, domain).select(F.col("dst").alias("id")).distinct()


def arcs_feeding_domain(service_closure: DataFrame, cross: DataFrame, domain: int) -> DataFrame:
    """Closure pairs that end with a cross arc into the domain (plain reading, reported only)."""
    own = cross_arcs_of(cross, domain)
    up = service_closure.unionByName(self_pairs(own, "src")).select("src", F.col("dst").alias("t"))
    return up.join(own.select(F.col("src").alias("t"), "dst"), "t").select("src", "dst").distinct()


def arcs_leaving_domain(domain_closure: DataFrame, cross: DataFrame, domain: int) -> DataFrame:
    """Closure pairs that start with a cross arc into the domain."""
    own = cross_arcs_of(cross, domain)
    down = domain_closure.unionByName(self_pairs(own, "dst")).select(F.col("src").alias("t"), "dst")
    return own.select("src", F.col("dst").alias("t")).join(down, "t").select("src", "dst").distinct()
