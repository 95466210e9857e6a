"""Role graphs derived from the given tables (F-COM, F-RND, F-LAT, F-CHAIN, F-CONV, F-DOC, F-URL, F-FIG)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rolereach.functions import ids
from rolereach.functions.ids import role_id
from rolereach.functions.privsets import pack
from rolereach.operators.relations import pairs_of
from rolereach.schemas import pairs
from rolereach.sources.tables import table


@dataclass
class Graphs:
    """A provider's hierarchy, the domains' hierarchies and the cross arcs; optional privilege masks."""

    service: DataFrame
    domain: DataFrame
    cross: DataFrame
    masks: DataFrame | None = None


def _order_domain():
    return F.substring("o_orderpriority", 1, 1).cast("long")


def commerce(spark: SparkSession, sf_dir: str, shortcuts: bool = False, suppliers: bool = False) -> Graphs:
    """F-COM: region, nation, customer; cross arcs to orders that are not pending; orders to parts by priority domain."""
    nation = table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey")
    customer = table(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    orders = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_discount")
    service = pairs(nation.select(role_id(0, ids.REGION, F.col("n_regionkey")).alias("src"), role_id(0, ids.NATION, F.col("n_nationkey")).alias("dst"))).unionByName(
        pairs(customer.select(role_id(0, ids.NATION, F.col("c_nationkey")).alias("src"), role_id(0, ids.CUSTOMER, F.col("c_custkey")).alias("dst")))
    )
    order = role_id(_order_domain(), ids.ORDER, F.col("o_orderkey"))
    part = role_id(_order_domain(), ids.PART, F.col("l_partkey"))
    who = role_id(0, ids.CUSTOMER, F.col("o_custkey"))
    cross = pairs(orders.filter("o_orderstatus <> 'P'").select(who.alias("src"), order.alias("dst")))
    bought = lines.join(orders, lines.l_orderkey == orders.o_orderkey)
    domain = pairs(bought.select(order.alias("src"), part.alias("dst"))).distinct()
    if suppliers:
        domain = domain.unionByName(pairs(bought.select(part.alias("src"), role_id(_order_domain(), ids.SUPPLIER, F.col("l_suppkey")).alias("dst"))).distinct())
    if shortcuts:
        cross = cross.unionByName(pairs(bought.filter("o_orderstatus <> 'P' AND l_discount = 0.10").select(who.alias("src"), part.alias("dst"))).distinct())
    return Graphs(service, domain, cross)


def pending_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The cross arcs that F-COM holds back: customer to pending order, by order key."""
    orders = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority").filter("o_orderstatus = 'P'")
    return orders.select(role_id(0, ids.CUSTOMER, F.col("o_custkey")).alias("src"), role_id(_order_domain(), ids.ORDER, F.col("o_orderkey")).alias("dst"), "o_orderkey")


def random_ranked(spark: SparkSession, sf_dir: str, nodes: int = 100) -> DataFrame:
    """F-RND candidates (src, dst, rank): residues of order and part keys, from the smaller to the larger."""
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey").filter(F.col("l_orderkey") % nodes != F.col("l_partkey") % nodes)
    a, b = F.col("l_orderkey") % nodes, F.col("l_partkey") % nodes
    found = lines.groupBy(F.least(a, b).cast("long").alias("src"), F.greatest(a, b).cast("long").alias("dst")).agg(F.min("l_orderkey").alias("first"))
    return found.withColumn("rank", F.row_number().over(Window.orderBy("first", "src", "dst"))).select("src", "dst", "rank")


def random_graph(spark: SparkSession, sf_dir: str, nodes: int = 100, arcs: int = 500) -> DataFrame:
    return random_ranked(spark, sf_dir, nodes).filter(F.col("rank") <= arcs).select("src", "dst")


#: Domains of the privilege lattices, fixed values.
EVENT_DOMAINS = {"click": 1, "error": 2, "purchase": 3, "signup": 4, "view": 5}


def event_masks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """F-LAT before merging: rows (domain, user_id, mask), a user's privileges in each event type."""
    ev = table(spark, sf_dir, "events", "user_id", "event_type", "props")
    domain = F.coalesce(*(F.when(F.col("event_type") == k, F.lit(v)) for k, v in EVENT_DOMAINS.items()))
    p = F.floor(F.get_json_object("props", "$.k").cast("long") / 10).cast("int")
    return ev.select(domain.alias("domain"), F.col("user_id").cast("long").alias("user_id"), p.alias("p")).filter("p IS NOT NULL").groupBy("domain", "user_id").agg(pack("p").alias("mask"))


def lattice_roles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """F-LAT roles (role, mask): one per domain and distinct mask, named by its least user."""
    m = event_masks(spark, sf_dir).groupBy("domain", "mask").agg(F.min("user_id").alias("k"))
    return m.select(role_id(F.col("domain"), ids.USER, F.col("k")).alias("role"), "mask")


def service_masks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows (c_custkey, mask): the (priority, status) codes of each customer's orders."""
    o = table(spark, sf_dir, "orders", "o_custkey", "o_orderstatus", "o_orderpriority")
    status = F.when(F.col("o_orderstatus") == "F", 0).when(F.col("o_orderstatus") == "O", 1).otherwise(2)
    code = (F.substring("o_orderpriority", 1, 1).cast("int") - 1) * 3 + status
    return o.select("o_custkey", code.alias("p")).groupBy("o_custkey").agg(pack("p").alias("mask"))


def lattice(spark: SparkSession, sf_dir: str) -> Graphs:
    """F-LAT: five event domains and the customers' lattice, with cross arcs from each customer to its user's roles."""
    from rolereach.operators.privileges import hasse_arcs

    roles = lattice_roles(spark, sf_dir)
    customers = service_masks(spark, sf_dir)
    merged = customers.groupBy("mask").agg(F.min("o_custkey").alias("k"))
    service_roles = merged.select(role_id(0, ids.CUSTOMER, F.col("k")).alias("role"), "mask")
    users = event_masks(spark, sf_dir)
    n = table(spark, sf_dir, "events", "user_id").agg(F.max("user_id").alias("n"))
    named = users.join(roles.select(ids.role_domain("role").alias("domain"), "mask", "role"), ["domain", "mask"]).select("user_id", "role")
    linked = customers.join(merged, "mask").crossJoin(F.broadcast(n))
    linked = linked.select(role_id(0, ids.CUSTOMER, F.col("k")).alias("src"), (F.col("o_custkey") % (F.col("n") + 1)).alias("user_id"))
    cross = linked.join(named, "user_id").select("src", F.col("role").alias("dst")).distinct()
    masks = roles.unionByName(service_roles)
    return Graphs(hasse_arcs(service_roles), hasse_arcs(roles), cross, masks)


def event_chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """F-CHAIN: each event to the next of its user; plus ``pos`` in the chain (from 1)."""
    ev = table(spark, sf_dir, "events", "event_id", "user_id", "ts")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    nxt = ev.select("user_id", F.col("event_id").alias("src"), F.lead("event_id").over(order).alias("dst"), F.row_number().over(order).alias("pos"))
    return nxt.filter("dst IS NOT NULL").select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), "user_id", "pos")


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """F-CONV: each turn of a conversation to the next one."""
    t = table(spark, sf_dir, "conversations", "conv_id", "turn")
    order = Window.partitionBy("conv_id").orderBy("turn")
    nxt = t.select("conv_id", "turn", F.lead("turn").over(order).alias("next")).filter("next IS NOT NULL")
    return nxt.select(role_id(0, ids.TURN, F.col("conv_id") * 1000 + F.col("turn")).alias("src"), role_id(0, ids.TURN, F.col("conv_id") * 1000 + F.col("next")).alias("dst"))


def documents(spark: SparkSession, sf_dir: str) -> Graphs:
    """F-DOC: nation to language (by nation number), language to its sources, source to its documents."""
    langs = ["de", "en", "es", "fr"]
    d = table(spark, sf_dir, "documents", "doc_id", "lang", "source").filter(F.col("lang").isin(langs) & F.col("source").isNotNull())
    lang = F.coalesce(*(F.when(F.col("lang") == x, F.lit(k)) for k, x in enumerate(langs)))
    d = d.select("doc_id", lang.alias("lang"), F.regexp_replace("source", "[^0-9]", "").cast("long").alias("s"))
    nation = table(spark, sf_dir, "nation", "n_nationkey")
    cross = pairs(nation.select(role_id(0, ids.NATION, F.col("n_nationkey")).alias("src"), role_id(1, ids.LANG, F.col("n_nationkey") % 4).alias("dst")))
    lang_role, source_role = role_id(1, ids.LANG, F.col("lang")), role_id(1, ids.LANG_SOURCE, F.col("lang") * 1000 + F.col("s"))
    upper = pairs(d.select(lang_role.alias("src"), source_role.alias("dst"))).distinct()
    lower = pairs(d.select(source_role.alias("src"), role_id(1, ids.DOCUMENT, F.col("doc_id")).alias("dst"))).distinct()
    region = table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey")
    service = pairs(region.select(role_id(0, ids.REGION, F.col("n_regionkey")).alias("src"), role_id(0, ids.NATION, F.col("n_nationkey")).alias("dst")))
    return Graphs(service, upper.unionByName(lower), cross)


def document_conflicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Restricted pairs of F-DOC: nations of region 3 must not reach toxic documents."""
    bad = table(spark, sf_dir, "labels", "doc_id", "toxic").filter("toxic = 1").select(role_id(1, ids.DOCUMENT, F.col("doc_id")).alias("dst"))
    some = table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey").filter("n_regionkey = 3").select(role_id(0, ids.NATION, F.col("n_nationkey")).alias("src"))
    return bad.crossJoin(F.broadcast(some)).select("src", "dst")


def url_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """F-URL: (parent, child) names, registered host (last two labels) to host to page."""
    p = table(spark, sf_dir, "pages", "page_id", "url").withColumn("host", F.parse_url("url", F.lit("HOST"))).filter("host IS NOT NULL")
    base = F.regexp_extract("host", r"([^.]+\.[^.]+)$", 1)
    page = F.concat(F.lit("page:"), F.col("page_id").cast("string"))
    upper = p.select(F.concat(F.lit("base:"), base).alias("parent"), F.concat(F.lit("host:"), "host").alias("child"))
    return upper.unionByName(p.select(F.concat(F.lit("host:"), "host").alias("parent"), page.alias("child"))).distinct()


def named(text: str) -> int:
    """A name of the worked examples, letter and number, as an id: a is domain 0."""
    return (ord(text[0]) - 97) * ids.DOMAIN + int(text[1:])


def figure_pairs(spark: SparkSession, text: str) -> DataFrame:
    """Pairs written like ``a4>b4 a6>b7``."""
    return pairs_of(spark, [tuple(map(named, p.split(">"))) for p in text.split()])


#: F-FIG part (i): the arcs that the worked examples name, and completion arcs of our own.
FIGURE_CROSS = "a4>b4 a6>b7 a8>b9 a9>c2 a10>c4 a5>c5 a10>d7 a11>d4"
FIGURE_DOMAIN = "b7>b11 c2>c5 c4>c7 c4>c8 c7>c9 c7>c10 c8>c10 d4>d7 c3>c7 b3>b7 b3>b8 b8>b11 d4>d6 d6>d9"
FIGURE_EXPOSED = "b7>b11 c2>c5 c4>c7 c4>c8 c7>c9 c7>c10 c8>c10 d4>d7"
FIGURE_COMPLETION = "a1>a4 a1>a5 a1>a6 a5>a9 a1>a8 a1>a10 a1>a11"


def figure(spark: SparkSession) -> Graphs:
    """F-FIG part (i), without the arcs that only its hidden part holds below d4."""
    domain = " ".join(p for p in FIGURE_DOMAIN.split() if p not in ("d4>d6", "d6>d9"))
    return Graphs(figure_pairs(spark, FIGURE_COMPLETION), figure_pairs(spark, domain), figure_pairs(spark, FIGURE_CROSS))
