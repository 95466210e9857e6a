"""The experiment workloads and the registered queries (W1-W13, 2.16)."""

from __future__ import annotations

import functools
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rolereach.functions import ids
from rolereach.functions.ids import role_domain, role_id, role_kind
from rolereach.functions.privsets import mask_value
from rolereach.operators import access, classify, crossarc, exposed, minimal, privileges, roles, static
from rolereach.operators.incremental import cut_by_parts, delete_closed_set, delete_literal, insert_closed_set, insert_literal, reflexive
from rolereach.operators.relations import flipped, minus, pairs_of, union
from rolereach.operators.stores import CallLog, build_stores
from rolereach.plans import cost, planner, sql_surface
from rolereach.plans.service import Service
from rolereach.sources import fixtures
from rolereach.sources.shared import settled
from rolereach.sources.tables import table
from rolereach.streaming import events

BATCHES = (50, 100, 150, 200, 250)
_STATES: dict[tuple, object] = {}


def stored(spark: SparkSession, sf_dir: str, name: str, build: Callable):
    """The maintained state of one graph: loaded once per session, as a provider keeps it between updates."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _STATES:
        _STATES[key] = build()
    return _STATES[key]


def _own_graph(query: Callable) -> Callable:
    """The query on a random graph that it reads from the table itself, not on one that an earlier query loaded."""

    @functools.wraps(query)
    def run(spark, sf_dir):
        for key in [k for k in _STATES if k[:2] == (spark.sparkContext.applicationId, sf_dir) and k[2].startswith("rnd")]:
            del _STATES[key]
        return query(spark, sf_dir)

    return run


# --- commerce -------------------------------------------------------------


def com_state(spark: SparkSession, sf_dir: str):
    def build():
        g = fixtures.commerce(spark, sf_dir)
        customers = table(spark, sf_dir, "customer", "c_custkey").select(role_id(0, ids.CUSTOMER, F.col("c_custkey")).alias("id"))
        nodes = settled(g.service.select(F.col("src").alias("id")).unionByName(g.service.select(F.col("dst").alias("id"))).unionByName(customers).distinct())
        return build_stores(g.service, g.domain, g.cross, nodes)

    return stored(spark, sf_dir, "com", build)


def reach_print(closure: DataFrame) -> DataFrame:
    """A relation's rows (src, reached, total): the number of targets and a sum over them."""
    return closure.groupBy("src").agg(F.count("*").alias("reached"), F.sum(F.col("dst") % 1_000_003).alias("total"))


def com_closure_by_kind(spark, sf_dir):
    t = com_state(spark, sf_dir)[0].closure
    return t.groupBy(role_kind("src").alias("src_kind"), role_kind("dst").alias("dst_kind"), role_domain("dst").alias("domain")).agg(F.count("*").alias("pairs"))


def com_exposed_graph_size(spark, sf_dir):
    provider, domain = com_state(spark, sf_dir)
    g = fixtures.commerce(spark, sf_dir)
    seen = exposed.exposed_graph(g.service, g.cross, domain.arcs, domain.closure)
    every = exposed.global_graph(g.service, g.domain, g.cross)
    return exposed.exposure_stats(exposed=(seen, provider.closure), minimal=(provider.arcs, provider.closure), everything=(every, union(provider.closure, domain.closure)))


def com_hidden_roles(spark, sf_dir):
    provider, domain = com_state(spark, sf_dir)
    return exposed.hidden_roles(domain.arcs, provider.declared, domain.closure)


def com_access_batch(spark, sf_dir):
    provider, _ = com_state(spark, sf_dir)
    asked = events.parsed(table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "props")).filter("op = 'request'")
    pairs = events.as_pairs(asked, table(spark, sf_dir, "orders", "o_orderkey", "o_orderpriority"))
    return access.authorise(pairs, provider.closure).select("event_id", "src", "dst", "allowed")


def com_reach_topk(spark, sf_dir):
    return access.most_powerful(com_state(spark, sf_dir)[0].closure, 25)


def com_shared_topk(spark, sf_dir):
    return access.most_shared(com_state(spark, sf_dir)[0].closure, 5)


def com_domain_matrix_cube(spark, sf_dir):
    return access.domain_cube(com_state(spark, sf_dir)[0].closure)


def com_domain_pivot(spark, sf_dir):
    m = access.domain_matrix(com_state(spark, sf_dir)[0].closure, [0, 1, 2, 3, 4, 5])
    return m.select("from_domain", *(F.col(str(k)).alias(f"to_{k}") for k in range(6)))


def _pending(spark, sf_dir, n):
    return fixtures.pending_orders(spark, sf_dir).orderBy("o_orderkey").limit(n).select("src", "dst")


def com_insert_cross_arc(spark, sf_dir):
    provider, domain = com_state(spark, sf_dir)
    r = _pending(spark, sf_dir, 1).first()
    return reach_print(crossarc.insert_cross_arc(provider, domain, r["src"], r["dst"])[0].closure)


def com_insert_cross_arc_graph(spark, sf_dir):
    provider, domain = com_state(spark, sf_dir)
    r = _pending(spark, sf_dir, 1).first()
    return reach_print(crossarc.insert_cross_arc(provider, domain, r["src"], r["dst"])[0].arcs)


def com_delete_cross_arc(spark, sf_dir):
    provider, _ = com_state(spark, sf_dir)
    r = provider.declared.orderBy(F.col("dst") % ids.KIND).first()
    return reach_print(crossarc.delete_cross_arc(provider, r["src"], r["dst"])[0].closure)


def com_cross_batch_whole(spark, sf_dir):
    """The whole pending set in one batch."""
    provider, domain = com_state(spark, sf_dir)
    every = fixtures.pending_orders(spark, sf_dir).select("src", "dst")
    return reach_print(crossarc.apply_cross_batch(provider, domain, every)[0].closure)


def com_delete_domain(spark, sf_dir):
    return reach_print(roles.delete_domain(com_state(spark, sf_dir)[0], 3)[0].closure)


def com_delete_domain_core(spark, sf_dir):
    return reach_print(roles.delete_domain(com_state(spark, sf_dir)[0], 3, via="core")[0].closure)


def com_insert_domain(spark, sf_dir):
    provider, domain = com_state(spark, sf_dir)
    own = domain.arcs.filter(role_domain("src") == 3)
    cross = provider.declared.filter(role_domain("dst") == 3)
    fresh, _, _ = roles.replace_domain(provider, domain, 3, settled(own), settled(cross))
    return reach_print(fresh.closure)


def com_masked_customers(spark, sf_dir):
    """A4: the name in full for the first three nations, in part for the next ten, as a digest for the rest."""
    c = table(spark, sf_dir, "customer", "c_custkey", "c_name", "c_nationkey")
    level = F.when(F.col("c_nationkey") < 3, "full").when(F.col("c_nationkey") < 13, "partial").otherwise("encrypted")
    return c.select("c_custkey", mask_value(level, F.col("c_name")).alias("shown"))


def com_conflicts(spark, sf_dir):
    """Customers of segment MACHINERY must not reach parts of Brand#1."""
    t = com_state(spark, sf_dir)[0].closure
    who = table(spark, sf_dir, "customer", "c_custkey", "c_mktsegment").filter("c_mktsegment = 'MACHINERY'").select(role_id(0, ids.CUSTOMER, F.col("c_custkey")).alias("src"))
    what = table(spark, sf_dir, "part", "p_partkey", "p_brand").filter("p_brand = 'Brand#1'").select(F.col("p_partkey").alias("key"))
    # The restriction is a rule, not a table of pairs: two semi-joins in place of their product.
    some = t.filter((role_kind("src") == ids.CUSTOMER) & (role_kind("dst") == ids.PART)).join(who, "src", "left_semi")
    return some.withColumn("key", F.col("dst") % ids.KIND).join(F.broadcast(what) if what.count() < 1_000_000 else what, "key", "left_semi").select("src", "dst")


def com_shortcuts_redundant(spark, sf_dir):
    """Cross arcs from customers straight to parts they reach through an order."""
    g = fixtures.commerce(spark, sf_dir, shortcuts=True)
    every = exposed.global_graph(g.service, g.domain, g.cross)
    return minimal.redundant_arcs(every, com_state(spark, sf_dir)[0].closure)


def com_hiding_score(spark, sf_dir):
    """What a cross arc to each pending order would expose."""
    domain = com_state(spark, sf_dir)[1]
    cand = fixtures.pending_orders(spark, sf_dir).select(F.col("dst").alias("id"))
    return exposed.hiding_score(domain.closure, cand)


def com_feeding_domain(spark, sf_dir):
    """Pairs of customers and above with the heads of domain 2's cross arcs, counted by source."""
    provider, _ = com_state(spark, sf_dir)
    t0 = provider.closure.filter(role_domain("dst") == 0)
    return exposed.arcs_feeding_domain(t0, provider.declared, 2).groupBy("src").agg(F.count("*").alias("heads"))


# --- random graphs --------------------------------------------------------


def rnd_ranked(spark, sf_dir, nodes=100):
    return stored(spark, sf_dir, f"rnd{nodes}", lambda: settled(fixtures.random_ranked(spark, sf_dir, nodes)))


def rnd_state(spark, sf_dir, arcs=500, nodes=100) -> planner.GlobalState:
    def build():
        a = settled(rnd_ranked(spark, sf_dir, nodes).filter(F.col("rank") <= arcs).select("src", "dst"))
        return planner.GlobalState(a, static.static_closure(a))

    return stored(spark, sf_dir, f"rnd{nodes}-{arcs}", build)


def rnd_batch(spark, sf_dir, low, high, nodes=100) -> DataFrame:
    return rnd_ranked(spark, sf_dir, nodes).filter((F.col("rank") > low) & (F.col("rank") <= high)).select("src", "dst")


def _rnd_closure(arcs, method):
    return lambda spark, sf_dir: static.static_closure(fixtures.random_graph(spark, sf_dir, 100, arcs), method)


def _rnd_insert(b, policy="auto"):
    return lambda spark, sf_dir: planner.insert_batch(rnd_state(spark, sf_dir), rnd_batch(spark, sf_dir, 500, 500 + b), policy).closure


def _rnd_delete(b, policy="auto", localise=True):
    return lambda spark, sf_dir: planner.delete_batch(rnd_state(spark, sf_dir), rnd_batch(spark, sf_dir, 500 - b, 500), policy, localise=localise).closure


def rnd_insert_star(spark, sf_dir):
    """A closed batch: new arcs into one sink."""
    state, more = rnd_state(spark, sf_dir), settled(rnd_batch(spark, sf_dir, 500, 750))
    sink = more.groupBy("dst").agg(F.count("*").alias("n")).orderBy(F.col("n").desc(), "dst").first()["dst"]
    return insert_closed_set(state.closure, more.filter(F.col("dst") == sink)).apply(state.closure)


def rnd_delete_star(spark, sf_dir):
    state = rnd_state(spark, sf_dir)
    sink = state.arcs.groupBy("dst").agg(F.count("*").alias("n")).orderBy(F.col("n").desc(), "dst").first()["dst"]
    return delete_closed_set(state.arcs, state.closure, state.arcs.filter(F.col("dst") == sink)).apply(state.closure)


def rnd_replace_arcs(spark, sf_dir):
    """M5: ten arcs out, ten others in."""
    state = rnd_state(spark, sf_dir)
    return planner.apply_batch(state, rnd_batch(spark, sf_dir, 500, 510), rnd_batch(spark, sf_dir, 490, 500)).closure


def rnd_redundant_arcs(spark, sf_dir):
    state = rnd_state(spark, sf_dir)
    return minimal.redundant_arcs(state.arcs, state.closure)


def rnd_reduction(spark, sf_dir):
    state = rnd_state(spark, sf_dir)
    return minimal.reduce_graph(state.arcs, state.closure)


def rnd_redundant_after_insert(spark, sf_dir):
    """R2 on a minimal graph after 40 new arcs, of which some are redundant themselves."""
    state = rnd_state(spark, sf_dir)
    small = settled(minimal.reduce_graph(state.arcs, state.closure))
    new = settled(minus(rnd_batch(spark, sf_dir, 500, 750), state.closure).orderBy("src", "dst").limit(40))
    t = classify.insert_any_set(state.closure, new).apply(state.closure)
    return minimal.redundant_after(union(small, new), t, new)


def rnd_antichain_layers(spark, sf_dir):
    return classify.antichain_layers(rnd_state(spark, sf_dir).closure, rnd_batch(spark, sf_dir, 500, 600))


def rnd_closed_violations(spark, sf_dir):
    state = rnd_state(spark, sf_dir)
    return classify.closed_set_violations(state.arcs, state.closure, rnd_batch(spark, sf_dir, 500, 520)).select("rule", "src", "dst", "to_src", "to_dst").distinct()


def rnd_cartesian_blocks(spark, sf_dir):
    """Sizes of the complete blocks of a batch."""
    b = classify.cartesian_blocks(rnd_batch(spark, sf_dir, 500, 750))
    return b.groupBy("block").agg(F.countDistinct("src").alias("tails"), F.countDistinct("dst").alias("heads"), F.count("*").alias("pairs"), F.min("src").alias("first")).drop("block")


def rnd_node_batch(spark, sf_dir):
    """A tenth of the nodes leaves."""
    state = rnd_state(spark, sf_dir)
    ids_ = union(state.arcs, flipped(state.arcs)).select(F.col("src").alias("id")).distinct().filter("id % 10 < 1")
    return planner.delete_nodes(state, ids_).closure


def _nodes_out(p):
    """P tenths of the nodes leave in one batch."""

    def query(spark, sf_dir):
        state = rnd_state(spark, sf_dir)
        ids_ = union(state.arcs, flipped(state.arcs)).select(F.col("src").alias("id")).distinct().filter(F.col("id") % 10 < p)
        return planner.delete_nodes(state, settled(ids_)).closure

    return query


def _nodes_in(p):
    """P tenths of the nodes arrive in one batch, with all their arcs."""

    def query(spark, sf_dir):
        every = rnd_state(spark, sf_dir).arcs
        touch = (F.col("src") % 10 < p) | (F.col("dst") % 10 < p)
        rest = settled(every.filter(~touch))
        state = planner.GlobalState(rest, static.static_closure(rest))
        return planner.insert_nodes(state, settled(every.filter(touch))).closure

    return query


def exp_core_calls(spark, sf_dir):
    """Core calls of the comparators' policies for the same twenty arcs in."""
    state, rows = rnd_state(spark, sf_dir), []
    for policy in ("single", "antichain", "auto"):
        log = CallLog()
        planner.insert_batch(state, settled(rnd_batch(spark, sf_dir, 500, 520)), policy, log)
        rows.append((policy, log.calls))
    return spark.createDataFrame(rows, "policy string, calls long")


def exp_closure_sizes(spark, sf_dir):
    """The maintained closure's pairs after each batch, in and out, as the recomputation of the SQL finds them."""
    state, out = rnd_state(spark, sf_dir), None
    for b in BATCHES:
        more, less = settled(rnd_batch(spark, sf_dir, 500, 500 + b)), settled(rnd_batch(spark, sf_dir, 500 - b, 500))
        for name, after in (("insert", planner.insert_batch(state, more)), ("delete", planner.delete_batch(state, less))):
            row = after.closure.agg(F.count("*").alias("pairs")).select(F.lit(name).alias("op"), F.lit(b).alias("arcs"), "pairs")
            out = row if out is None else out.unionByName(row)
    return out


def rnd_insert_sql(spark, sf_dir):
    """M1 in SQL over views."""
    state = rnd_state(spark, sf_dir)
    more = minus(rnd_batch(spark, sf_dir, 500, 750), state.closure).orderBy("src", "dst").limit(1)
    state.closure.createOrReplaceTempView("rr_closure")
    settled(more).createOrReplaceTempView("rr_update")
    return settled(sql_surface.insert_by_sql(spark, "rr_closure", "rr_update"))


def rnd_delete_sql(spark, sf_dir):
    state = rnd_state(spark, sf_dir)
    state.arcs.createOrReplaceTempView("rr_arcs")
    state.closure.createOrReplaceTempView("rr_closure")
    settled(rnd_batch(spark, sf_dir, 499, 500)).createOrReplaceTempView("rr_update")
    return settled(sql_surface.delete_by_sql(spark, "rr_arcs", "rr_closure", "rr_update"))


def rnd_co_access(spark, sf_dir):
    """Roles that reach both members of a pair (9k, 9k + 5)."""
    t = rnd_state(spark, sf_dir).closure
    pairs = spark.range(1, 10).select((F.col("id") * 9).alias("a"), (F.col("id") * 9 + 5).alias("b"))
    return minimal.co_access_violations(t, pairs)


def rnd_mutual_conflict(spark, sf_dir):
    t = rnd_state(spark, sf_dir).closure
    pairs = spark.range(1, 10).select((F.col("id") * 9).alias("a"), (F.col("id") * 9 + 5).alias("b"))
    return minimal.mutual_conflict_violations(t, pairs)


def rnd1k_closure(spark, sf_dir):
    """Ten times the nodes and arcs; closure by source."""
    return reach_print(rnd_state(spark, sf_dir, 5000, 1000).closure)


def rnd1k_insert(spark, sf_dir):
    return reach_print(planner.insert_batch(rnd_state(spark, sf_dir, 5000, 1000), rnd_batch(spark, sf_dir, 5000, 5500, 1000)).closure)


def rnd1k_delete(spark, sf_dir):
    return reach_print(planner.delete_batch(rnd_state(spark, sf_dir, 5000, 1000), rnd_batch(spark, sf_dir, 4500, 5000, 1000)).closure)


def rnd5k_insert(spark, sf_dir):
    """Fifty times the nodes, sparser."""
    return reach_print(planner.insert_batch(rnd_state(spark, sf_dir, 5000, 5000), settled(rnd_batch(spark, sf_dir, 5000, 5500, 5000))).closure)


def rnd5k_delete(spark, sf_dir):
    return reach_print(planner.delete_batch(rnd_state(spark, sf_dir, 5000, 5000), settled(rnd_batch(spark, sf_dir, 4500, 5000, 5000))).closure)


def com_supplier_closure(spark, sf_dir):
    """The commerce graph with suppliers below parts, counted by kinds."""
    g = fixtures.commerce(spark, sf_dir, suppliers=True)
    t = static.compose_exposed_closure(static.static_closure(g.service), g.cross, static.static_closure(g.domain))
    return t.groupBy(role_kind("src").alias("src_kind"), role_kind("dst").alias("dst_kind")).agg(F.count("*").alias("pairs"))


# --- privilege lattices ---------------------------------------------------


def lat_state(spark, sf_dir, domain=1) -> privileges.Lattice:
    return stored(spark, sf_dir, f"lat{domain}", lambda: privileges.lattice_of(fixtures.lattice_roles(spark, sf_dir).filter(role_domain("role") == domain)))


def _least_role(state, most=False):
    n = F.bit_count("mask")
    return state.masks.orderBy(n.desc() if most else n, "role").first()


def _first_bit(mask: int, on: bool) -> int:
    return next(p for p in range(10) if (mask >> p & 1) == on)


def lat_roles(spark, sf_dir):
    return fixtures.lattice_roles(spark, sf_dir)


def lat_hasse(spark, sf_dir):
    return privileges.hasse_arcs(fixtures.lattice_roles(spark, sf_dir))


def lat_closure(spark, sf_dir):
    return static.static_closure(privileges.hasse_arcs(fixtures.lattice_roles(spark, sf_dir)))


def lat_reducible_users(spark, sf_dir):
    m = fixtures.event_masks(spark, sf_dir)
    return minimal.reducible_pairs(m.select(role_id(F.col("domain"), ids.USER, F.col("user_id")).alias("role"), "mask"))


def lat_grant_args(spark, sf_dir):
    state = lat_state(spark, sf_dir)
    r = _least_role(state)
    return state, r["role"], _first_bit(r["mask"], False)


def lat_revoke_args(spark, sf_dir):
    state = lat_state(spark, sf_dir)
    r = _least_role(state, most=True)
    return state, r["role"], _first_bit(r["mask"], True)


def lat_affected_grant(spark, sf_dir):
    return privileges.affected_by_grant(*lat_grant_args(spark, sf_dir))


def lat_affected_revoke(spark, sf_dir):
    return privileges.affected_by_revoke(*lat_revoke_args(spark, sf_dir))


def _marked(state: privileges.Lattice) -> DataFrame:
    """A hierarchy as rows (src, dst, is_arc): its closure, with the arcs marked."""
    return state.closure.join(state.arcs.withColumn("a", F.lit(True)), ["src", "dst"], "left").select("src", "dst", F.coalesce("a", F.lit(False)).alias("is_arc"))


def lat_grant(spark, sf_dir):
    return _marked(privileges.grant_privilege(*lat_grant_args(spark, sf_dir)))


def lat_revoke(spark, sf_dir):
    return _marked(privileges.revoke_privilege(*lat_revoke_args(spark, sf_dir)))


def lat_null_args(spark, sf_dir):
    """The first role with one privilege, made by an inserted role with a free single privilege where there is none."""
    state = lat_state(spark, sf_dir)
    r = state.masks.filter(F.bit_count("mask") == 1).orderBy("role").first()
    if r is None:
        role = 1 * ids.DOMAIN + ids.USER * ids.KIND + 999_999
        state = stored(spark, sf_dir, "lat-null", lambda: roles.insert_role(state, role, 1))
        return state, role, 0
    return state, r["role"], _first_bit(r["mask"], True)


def lat_null_role(spark, sf_dir):
    return _marked(privileges.revoke_privilege(*lat_null_args(spark, sf_dir)))


def lat_merge_args(spark, sf_dir):
    """The first arc whose ends differ by one privilege: granting it to the lower role merges the two."""
    state = lat_state(spark, sf_dir)
    m = state.masks
    e = state.arcs.join(m.select(F.col("role").alias("src"), F.col("mask").alias("a")), "src").join(m.select(F.col("role").alias("dst"), F.col("mask").alias("b")), "dst")
    r = e.filter(F.bit_count("a") == F.bit_count("b") + 1).orderBy("src", "dst").first()
    return None if r is None else (state, r["dst"], (r["a"] ^ r["b"]).bit_length() - 1)


def lat_merge(spark, sf_dir):
    args = lat_merge_args(spark, sf_dir)
    return _marked(lat_state(spark, sf_dir) if args is None else privileges.grant_privilege(*args))


def lat_insert_role(spark, sf_dir):
    """The union of the two smallest roles' sets, if it is new."""
    state = lat_state(spark, sf_dir)
    two = state.masks.orderBy(F.bit_count("mask"), "role").limit(2).collect()
    mask = two[0]["mask"] | two[1]["mask"]
    role = 1 * ids.DOMAIN + ids.USER * ids.KIND + 888_888
    if state.masks.filter(F.col("mask") == mask).limit(1).count():
        return _marked(state)
    return _marked(roles.insert_role(state, role, mask))


def lat_delete_role(spark, sf_dir):
    """The role with most pairs around it leaves."""
    state = lat_state(spark, sf_dir)
    r = state.masks.orderBy(F.abs(F.bit_count("mask") - 5), "role").first()
    return _marked(roles.delete_role(state, r["role"]))


def lat_minimal_check(spark, sf_dir):
    """R5 per domain: rows (domain, redundant, reducible)."""
    every = fixtures.lattice_roles(spark, sf_dir)
    arcs = privileges.hasse_arcs(every)
    bad = minimal.redundant_arcs(arcs, privileges.inclusion_pairs(every)).groupBy(role_domain("src").alias("domain")).agg(F.count("*").alias("redundant"))
    twin = minimal.reducible_pairs(every).groupBy(role_domain("a").alias("domain")).agg(F.count("*").alias("reducible"))
    all_ = every.select(role_domain("role").alias("domain")).distinct()
    return all_.join(bad, "domain", "left").join(twin, "domain", "left").fillna(0, ["redundant", "reducible"])


def lat_provider(spark, sf_dir):
    def build():
        g = fixtures.lattice(spark, sf_dir)
        g = replace(g, cross=settled(g.cross), masks=settled(g.masks))
        # Inclusion is the closure of its arcs.
        own = [privileges.inclusion_pairs(g.masks.filter(c)) for c in (role_domain("role") == 0, role_domain("role") > 0)]
        return (*build_stores(g.service, g.domain, g.cross, closures=own), g)

    return stored(spark, sf_dir, "lat-provider", build)


def lat_exposed_closure_whole(spark, sf_dir):
    """W9 on the lattices, all customers with their cross arcs: the provider's closure by target domain."""
    return lat_provider(spark, sf_dir)[0].closure.groupBy(role_domain("dst").alias("domain")).agg(F.count("*").alias("pairs"), F.countDistinct("dst").alias("roles"))


def lat_sync_exposed_whole(spark, sf_dir):
    """A grant in domain 1, then the provider's slice of that domain by two joins."""
    provider, _, g = lat_provider(spark, sf_dir)
    state, role, p = lat_grant_args(spark, sf_dir)
    after = privileges.update_privilege(replace(state, cross=g.cross), role, p, True)
    t0 = provider.closure.filter(role_domain("dst") == 0)
    return privileges.sync_exposed(provider.closure, t0, after, 1).filter(role_domain("dst") == 1)


def lat_sync_stepwise_whole(spark, sf_dir):
    """P14 by core calls on the provider's state, for the grant that merges two roles."""
    provider, _, g = lat_provider(spark, sf_dir)
    args = lat_merge_args(spark, sf_dir) or lat_grant_args(spark, sf_dir)
    own = g.cross.filter(role_domain("dst") == 1)
    before, log = replace(args[0], cross=own), CallLog()
    after = privileges.update_privilege(before, args[1], args[2], True, log)
    out = privileges.sync_exposed_stepwise(provider, before, after, log.merges, log)
    return out.closure.filter(role_domain("dst") == 1)


# --- chains, conversations, documents, pages -------------------------------


def chain_state(spark, sf_dir):
    def build():
        a = settled(fixtures.event_chains(spark, sf_dir))
        return a, static.static_closure(a)

    return stored(spark, sf_dir, "chain", build)


def chain_closure(spark, sf_dir):
    """A user's events are a chain of their own, so the closure is worked out user by user."""
    return static.closure_by_parts(fixtures.event_chains(spark, sf_dir), "user_id").groupBy("src").agg(F.count("*").alias("reached"))


def chain_cut(spark, sf_dir):
    """The middle arc of every chain leaves: an antichain, so one deletion, worked out user by user."""
    arcs = settled(fixtures.event_chains(spark, sf_dir))
    half = arcs.groupBy("user_id").agg(F.floor((F.count("*") + 1) / 2).alias("pos"))
    gone = settled(arcs.join(half, ["user_id", "pos"]).select("src", "dst"))
    return cut_by_parts(arcs, gone, "user_id").groupBy("src").agg(F.count("*").alias("reached"))


def conv_recursive_sql(spark, sf_dir):
    return settled(static.static_closure(fixtures.turns(spark, sf_dir), "sql"))


def doc_state(spark, sf_dir):
    def build():
        g = fixtures.documents(spark, sf_dir)
        return build_stores(g.service, g.domain, g.cross)

    return stored(spark, sf_dir, "doc", build)


def doc_access_filter(spark, sf_dir):
    """Documents that nation 1 may read."""
    t = doc_state(spark, sf_dir)[0].closure
    d = table(spark, sf_dir, "documents", "doc_id", "lang", "source").withColumn("role", role_id(1, ids.DOCUMENT, F.col("doc_id")))
    return access.reachable_rows(t, 1 * 1 + ids.NATION * ids.KIND, d, "role").select("doc_id", "lang", "source")


def doc_conflicts(spark, sf_dir):
    return minimal.conflict_violations(doc_state(spark, sf_dir)[0].closure, fixtures.document_conflicts(spark, sf_dir))


def doc_co_access(spark, sf_dir):
    """Roles that reach both the first document of German and of English."""
    t = doc_state(spark, sf_dir)[0].closure
    d = table(spark, sf_dir, "documents", "doc_id", "lang")
    two = d.filter("lang IN ('de', 'en')").groupBy("lang").agg(F.min("doc_id").alias("k")).orderBy("lang").collect()
    a, b = (ids.DOMAIN + ids.DOCUMENT * ids.KIND + r["k"] for r in two)
    return minimal.co_access_violations(t, spark.createDataFrame([(a, b)], "a long, b long"))


def doc_guarded_insert(spark, sf_dir):
    """Attaching nation 3's region to French is refused or not, with its violations."""
    t = doc_state(spark, sf_dir)[0].closure
    region, lang = ids.REGION * ids.KIND + 4, ids.DOMAIN + ids.LANG * ids.KIND + 3
    bad = fixtures.document_conflicts(spark, sf_dir).select(F.lit(region).cast("long").alias("src"), "dst").distinct()
    one = pairs_of(spark, [(region, lang)])
    _, legal, violations = minimal.guarded(lambda c: insert_closed_set(c, one, 1), t, bad)
    return violations.agg(F.count("*").alias("violations")).select("violations", F.lit(legal).alias("legal"))


def url_tree_closure(spark, sf_dir):
    tree = fixtures.url_tree(spark, sf_dir)
    upper, lower = tree.filter("parent LIKE 'base:%'"), tree.filter("parent LIKE 'host:%'")
    far = upper.join(lower.select(F.col("parent").alias("child"), F.col("child").alias("page")), "child").select("parent", F.col("page").alias("child"))
    return tree.unionByName(far).groupBy("parent").agg(F.count("*").alias("below"))


# --- requests over time ---------------------------------------------------


def evt_decided(spark, sf_dir):
    provider, _ = com_state(spark, sf_dir)
    asked = events.parsed(table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "props")).filter("op = 'request'")
    return access.authorise(events.as_pairs(asked, table(spark, sf_dir, "orders", "o_orderkey", "o_orderpriority")), provider.closure)


def evt_request_decisions(spark, sf_dir):
    return evt_decided(spark, sf_dir).groupBy("allowed").agg(F.count("*").alias("requests"))


def evt_window_counts(spark, sf_dir):
    w = events.window_counts(evt_decided(spark, sf_dir), "1 day")
    return w.select(F.col("window.start").alias("day"), "allowed", "denied")


def evt_session_counts(spark, sf_dir):
    s = events.session_counts(evt_decided(spark, sf_dir), "2 hours")
    return s.groupBy("requests").agg(F.count("*").alias("sessions"))


def evt_asof_version(spark, sf_dir):
    """each request with the last grant event before it."""
    ev = events.parsed(table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "props"))
    versions = ev.filter("op = 'grant'").groupBy("ts").agg(F.max("event_id").alias("version")).select(F.col("ts").alias("valid_from"), "version")
    return access.version_at(ev.filter("op = 'request'").select("event_id", "ts"), versions).select("event_id", "version")


def evt_updates(spark, sf_dir):
    ev = events.parsed(table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "props"))
    return events.as_pairs(ev.filter("op IN ('insert_cross', 'delete_cross')"), table(spark, sf_dir, "orders", "o_orderkey", "o_orderpriority"))


def evt_replay_log(spark, sf_dir):
    """The update log played in two micro-batches, each one guarded commit."""
    provider, domain = com_state(spark, sf_dir)
    ops = settled(evt_updates(spark, sf_dir))
    ends = ops.agg(F.min("ts").alias("a"), F.max("ts").alias("b")).first()
    half = ends["a"] + (ends["b"] - ends["a"]) / 2
    live = Service(provider, domain)
    for k, part in enumerate((ops.filter(F.col("ts") < F.lit(half)), ops.filter(F.col("ts") >= F.lit(half)))):
        live.apply_log(part, f"batch-{k}")
    return reach_print(live.provider.closure)


def evt_refused_update(spark, sf_dir):
    """The first pending order must not be reached from its customer's region, so its cross arc is refused and nothing changes."""
    provider, domain = com_state(spark, sf_dir)
    first = settled(_pending(spark, sf_dir, 1))
    r = first.first()
    regions = provider.closure.filter(F.col("dst") == r["src"]).filter(role_kind("src") == ids.REGION).select("src")
    live = Service(provider, domain, restricted=regions.select("src", F.lit(r["dst"]).alias("dst")))
    made = live.execute("insert_cross", r["src"], r["dst"])
    return live.provider.closure.agg(F.count("*").alias("pairs")).select(F.lit(made.legal).alias("legal"), F.lit(made.violations.count()).cast("long").alias("violations"), "pairs")


# --- measures -------------------------------------------------------------


def cost_join_counts(spark, sf_dir):
    """Joins in the optimized plans of the literal core methods, on stored self-pairs; constants at any scale."""
    state = rnd_state(spark, sf_dir)
    one = settled(rnd_batch(spark, sf_dir, 499, 500))
    t, g = settled(reflexive(state.closure)), settled(reflexive(state.arcs))
    ins = cost.joins_of(lambda: insert_literal(t, one))
    dele = cost.joins_of(lambda: delete_literal(g, t, one))
    return spark.createDataFrame([("delete", dele), ("insert", ins)], "call string, joins int")


def cost_core_calls(spark, sf_dir):
    """Core calls of a cross arc in, a cross arc out, and a grant."""
    provider, domain = com_state(spark, sf_dir)
    logs = [CallLog() for _ in range(3)]
    r = _pending(spark, sf_dir, 1).first()
    crossarc.insert_cross_arc(provider, domain, r["src"], r["dst"], logs[0])
    r = provider.declared.orderBy(F.col("dst") % ids.KIND).first()
    crossarc.delete_cross_arc(provider, r["src"], r["dst"], logs[1])
    privileges.grant_privilege(*lat_grant_args(spark, sf_dir), logs[2])
    return spark.createDataFrame([("cross_delete", logs[1].calls <= 2), ("cross_insert", logs[0].calls <= 1), ("privilege", logs[2].calls <= 6)], "operation string, within boolean")


def cost_over_deletion(spark, sf_dir):
    """Suspects and repaired pairs of deleting the last arc."""
    state = rnd_state(spark, sf_dir)
    return cost.over_deletion(state.arcs, state.closure, rnd_batch(spark, sf_dir, 499, 500)).select("suspects", "repaired")


def fig_examples(spark, sf_dir):
    """Sizes that the worked examples state."""
    g = fixtures.figure(spark)
    provider, domain = build_stores(g.service, g.domain, g.cross)
    rows = [("exposed_domain_arcs", exposed.exposed_graph(g.service, g.cross, domain.arcs, domain.closure).filter(role_domain("src") != 0).count())]
    rows.append(("dropped_as_redundant", minus(g.cross, provider.arcs).count()))
    d1 = fixtures.figure_pairs(spark, "c4>c7 c4>c8 c7>c9 c7>c10 c8>c10")
    closed = classify.close_set(d1)
    rows.append(("closure_of_five_arcs", closed.count()))
    rows.append(("closed_in_exposed", int(classify.is_closed_set(provider.arcs, provider.closure, closed))))
    rows.append(("closed_in_domain", int(classify.is_closed_set(domain.arcs, domain.closure, closed))))
    fresh, _, _ = crossarc.insert_cross_arc(provider, domain, fixtures.named("a6"), fixtures.named("b3"))
    rows.append(("arcs_added_by_insert", minus(fresh.arcs, provider.arcs).count()))
    rows.append(("arcs_dropped_by_insert", minus(provider.arcs, fresh.arcs).count()))
    less, _ = crossarc.delete_cross_arc(provider, fixtures.named("a10"), fixtures.named("c4"))
    rows.append(("arcs_gone_by_delete", minus(provider.arcs, less.arcs).count()))
    return spark.createDataFrame(rows, "what string, n long")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    here = globals()
    plain = [n for n in here if "_" in n and n.split("_")[0] in ("com", "rnd", "rnd1k", "lat", "chain", "conv", "doc", "url", "evt", "cost", "fig", "exp", "rnd5k")]
    skip = {"com_state", "rnd_ranked", "rnd_state", "rnd_batch", "lat_state", "lat_grant_args", "lat_revoke_args", "lat_null_args", "lat_merge_args", "lat_provider", "chain_state", "doc_state", "evt_decided", "evt_updates"}
    out = {n: here[n] for n in plain if n not in skip}
    out |= {f"rnd_closure_{n}": _rnd_closure(n, "doubling") for n in (500, 750)}
    out |= {f"rnd_closure_500_{m}": _rnd_closure(500, m) for m in ("seminaive", "levels")}
    out |= {f"rnd_insert_{b}": _rnd_insert(b) for b in BATCHES} | {f"rnd_delete_{b}": _rnd_delete(b) for b in BATCHES}
    out |= {f"rnd_insert_20_{p}": _rnd_insert(20, p) for p in ("antichain", "cartesian")} | {f"rnd_delete_20_{p}": _rnd_delete(20, p) for p in ("antichain", "cartesian")}
    out |= {f"rnd_nodes_out_{10 * p}": _nodes_out(p) for p in (3, 5)} | {f"rnd_nodes_in_{10 * p}": _nodes_in(p) for p in (1, 3, 5)}
    out |= {"rnd_insert_4_single": _rnd_insert(4, "single"), "rnd_delete_4_single": _rnd_delete(4, "single"), "rnd_delete_20_whole": _rnd_delete(20, "antichain", localise=False)}
    return {n: _own_graph(q) if n.startswith(("rnd", "exp", "cost")) else q for n, q in out.items()}
