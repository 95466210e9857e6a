"""What the closure is for (A1-A6): decisions, reach, audits."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rolereach.functions.ids import role_domain, role_kind
from rolereach.functions.privsets import mask_value


def authorise(requests: DataFrame, closure: DataFrame) -> DataFrame:
    """A1: the requests (with src and dst) and ``allowed``; a role always reaches itself, a null end nothing."""
    known = closure.select("src", "dst", F.lit(True).alias("_in"))
    out = requests.join(known, ["src", "dst"], "left")
    allowed = F.coalesce(F.col("_in"), F.col("src") == F.col("dst"), F.lit(False))
    return out.select(*requests.columns, allowed.alias("allowed"))


def reach_of(closure: DataFrame, role: int) -> DataFrame:
    """A2: all that a role reaches; reads one source's rows."""
    return closure.filter(F.col("src") == role).select(F.col("dst").alias("id"))


def reached_by(closure: DataFrame, role: int) -> DataFrame:
    """A2: all that reach a role."""
    return closure.filter(F.col("dst") == role).select(F.col("src").alias("id"))


def reach_counts(closure: DataFrame) -> DataFrame:
    """A3: rows (src, domain, reached)."""
    return closure.groupBy("src", role_domain("dst").alias("domain")).agg(F.count("*").alias("reached"))


def most_powerful(closure: DataFrame, k: int) -> DataFrame:
    """A3: the k roles that reach most."""
    return closure.groupBy("src").agg(F.count("*").alias("reached")).orderBy(F.col("reached").desc(), "src").limit(k)


def most_shared(closure: DataFrame, k: int) -> DataFrame:
    """A3: the k roles of each domain that most roles reach."""
    n = closure.groupBy("dst").agg(F.count("*").alias("reached_by"))
    order = Window.partitionBy("domain").orderBy(F.col("reached_by").desc(), "dst")
    ranked = n.withColumn("domain", role_domain("dst")).withColumn("rank", F.row_number().over(order))
    return ranked.filter(F.col("rank") <= k).select("domain", "rank", "dst", "reached_by")


def domain_cube(closure: DataFrame) -> DataFrame:
    """A3: pair counts by (domain of src, domain of dst, kind of dst), with all subtotals; null marks a total."""
    keyed = closure.select(role_domain("src").alias("from_domain"), role_domain("dst").alias("to_domain"), role_kind("dst").alias("to_kind"))
    return keyed.cube("from_domain", "to_domain", "to_kind").agg(F.count("*").alias("pairs"))


def domain_matrix(closure: DataFrame, domains: list[int]) -> DataFrame:
    """A3: one row per source domain, one column per target domain."""
    keyed = closure.select(role_domain("src").alias("from_domain"), role_domain("dst").alias("to_domain"))
    return keyed.groupBy("from_domain").pivot("to_domain", domains).agg(F.count(F.lit(1))).fillna(0)


def approximate_reach(closure: DataFrame) -> DataFrame:
    """Distinct targets per source kind, estimated; for reports only."""
    return closure.groupBy(role_kind("src").alias("kind")).agg(F.approx_count_distinct("dst").alias("about"))


def visible(rows: DataFrame, value: str, level: str) -> DataFrame:
    """A4: the rows with a sensitive column shown by its level."""
    return rows.withColumn(value, mask_value(level, value))


def reachable_rows(closure: DataFrame, src: int, rows: DataFrame, role: str) -> DataFrame:
    """Rows whose role the given role reaches."""
    return rows.join(reach_of(closure, src), F.col(role) == F.col("id"), "left_semi")


def version_at(requests: DataFrame, versions: DataFrame) -> DataFrame:
    """each request with the latest version that began at or before its time (as-of join).

    A union ordered by time and one running ``last``: no pairing of requests with versions.
    ``requests`` need ts; ``versions`` are (valid_from, version).
    """
    r = requests.withColumns({"_v": F.lit(None).cast(versions.schema["version"].dataType), "_o": F.lit(1)})
    v = versions.select(F.col("valid_from").alias("ts"), F.col("version").alias("_v"), F.lit(0).alias("_o"))
    both = v.unionByName(r, allowMissingColumns=True)
    # Days part the timeline; what a day starts with is carried over from the days before.
    both = both.withColumn("_d", F.to_date("ts"))
    carry = v.groupBy(F.to_date("ts").alias("_d")).agg(F.max_by("_v", "ts").alias("_last"))
    days = both.select("_d").distinct().join(carry, "_d", "left")
    days = days.withColumn("_start", F.last("_last", True).over(Window.orderBy("_d").rowsBetween(Window.unboundedPreceding, -1))).select("_d", "_start")
    run = Window.partitionBy("_d").orderBy("ts", "_o").rowsBetween(Window.unboundedPreceding, 0)
    out = both.withColumn("_now", F.last("_v", True).over(run)).filter("_o = 1").join(days, "_d")
    return out.select(*requests.columns, F.coalesce("_now", "_start").alias("version"))


def valid_requests(requests: DataFrame, validity: DataFrame) -> DataFrame:
    """F8: requests whose time lies within a validity interval (src, dst, valid_from, valid_to) of their pair.

    The pair is the equi-join key; the interval is a filter on it.
    """
    hit = requests.join(validity, ["src", "dst"]).filter((F.col("ts") >= F.col("valid_from")) & (F.col("ts") < F.col("valid_to")))
    return hit.select(*requests.columns).distinct()
