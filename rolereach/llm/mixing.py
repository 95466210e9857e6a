"""Mixing sources to target weights by subset-sum budget fitting.

A source's budget is filled by whole passes over it and a remainder. The remainder
is fitted on the source's histogram of document lengths: first the same share of
every length, rounded, then a bounded-knapsack dynamic program over what is left, so that
the chosen lengths add up to the budget (or as near below it as lengths allow).
Which documents of a length are taken follows a seeded hash of the id.

A histogram has at most sqrt(2 x words) distinct lengths, so it fits one task
however many documents a source has.

Defined results: null and wordless texts have size 0 and nothing of them is taken;
a null source is a source of its own, last in order; repeated rows are documents of
their own; a source of size 0 gets target 0.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rolereach.llm.common import written

#: Hash prefixes that cut the documents of one length into ranked portions.
PORTIONS = 1024


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[float, ...] = (1.0, 2.0, 3.0), most: float = 3.0) -> DataFrame:
    """Rows (source, source_size, target) for rows (source, source_size).

    Sources in code-point order, null last, weigh ``weights``, repeating. A target is
    ``min(most x size, level x weight)``; the level makes the targets share all sizes.
    It is found by one ordered pass over the sources (one row each).
    """
    order = Window.orderBy(F.col("source").isNull(), "source")
    w = sizes.withColumn("_r", F.row_number().over(order) - 1).withColumn("_w", F.element_at(F.array(*map(F.lit, weights)), F.pmod("_r", F.lit(len(weights))).cast("int") + 1))
    w = w.withColumn("_cap", F.lit(most) * F.col("source_size"))
    by = Window.orderBy(F.col("_cap") / F.col("_w"), "_r")
    every = Window.partitionBy()
    w = (
        w.withColumn("_total", F.sum("source_size").over(every).cast("double"))
        .withColumn("_used", F.coalesce(F.sum("_cap").over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("_left", F.sum("_w").over(by.rowsBetween(0, Window.unboundedFollowing)))
        .withColumn("_level", (F.col("_total") - F.col("_used")) / F.col("_left"))
        .withColumn("_open", F.col("_level") * F.col("_w") <= F.col("_cap"))
    )
    level = F.min(F.when(F.col("_open"), F.struct(F.col("_cap") / F.col("_w"), "_r", "_level"))).over(every)["_level"]
    return w.withColumn("_l", level).select("source", "source_size", F.least(F.col("_cap"), F.coalesce(F.col("_l") * F.col("_w"), F.col("_cap"))).alias("target"))


def shares(lengths: np.ndarray, counts: np.ndarray, budget: int) -> tuple[np.ndarray, int]:
    """The budget's share of every length in whole documents, and the words that are left.

    Shares are rounded down, then up where most was lost, until no more is left than two of the longest documents hold.
    """
    words = int((lengths * counts).sum())
    if budget >= words:
        return counts.copy(), 0
    # Python's integers: products of counts and budgets may pass 63 bits.
    take = np.array([int(c) * budget // words for c in counts], dtype=np.int64)
    lost = [int(c) * budget % words for c in counts]
    rest, window = budget - int((lengths * take).sum()), 2 * int(lengths.max())
    for k in sorted(range(len(counts)), key=lambda k: (-lost[k], int(lengths[k]))):
        if rest <= window:
            break
        if lost[k]:
            take[k] += 1
            rest -= int(lengths[k])
    return take, rest


def fit_budget(lengths: np.ndarray, counts: np.ndarray, budget: int) -> np.ndarray:
    """How many documents of each length to take so that their words come to ``budget``, or just below.

    The same at any size: shares first, then a bounded knapsack over what is left, at most two of the longest documents.
    """
    lengths, counts = lengths.astype(np.int64), counts.astype(np.int64)
    if not len(lengths):
        return counts
    take, rest = shares(lengths, counts, budget)
    # Reachable sums as bits of one number; a length with m documents left is tried in portions 1, 2, 4 ...
    mask, reach, steps = (1 << rest + 1) - 1, 1, []
    for k in np.argsort(lengths, kind="stable"):
        size, left, portion = int(lengths[k]), int(counts[k] - take[k]), 1
        if not size or size > rest:
            continue
        left = min(left, rest // size)
        while left > 0 and not reach >> rest & 1:
            n = min(portion, left)
            after = (reach | reach << n * size) & mask
            if after != reach:
                steps.append((k, n, reach))
                reach = after
            left -= n
            portion *= 2
        if reach >> rest & 1:
            break
    at = reach.bit_length() - 1
    for k, n, before in reversed(steps):
        if not before >> at & 1:
            take[k] += n
            at -= n * int(lengths[k])
    return take


def mix(docs: DataFrame, seed: int = 17, weights: tuple[float, ...] = (1.0, 2.0, 3.0), most: int = 3, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", carry: tuple[str, ...] = ()) -> DataFrame:
    """One row per row of ``docs``: id, ``size``, ``source_size``, ``target``, ``copies`` and ``taken`` (size x copies), and the columns ``carry``."""
    sized = docs.select(
        F.col(id_col).alias("id"),
        F.col(source_col).cast("string").alias("source"),
        word_count(F.col(text_col)).alias("size"),
        *carry,
    ).withColumns(
        {
            "src": F.when(F.col("source").isNull(), "n").otherwise(F.concat(F.lit("s"), "source")),
            "rank": F.xxhash64(F.lit(seed), "id"),
            "portion": F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(PORTIONS)).cast("int"),
        }
    )
    sized = written(sized, "sized")
    targets = source_targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, float(most))
    targets = written(targets.withColumn("src", F.when(F.col("source").isNull(), "n").otherwise(F.concat(F.lit("s"), "source"))).drop("source"), "targets")
    lengths = sized.groupBy("src", "size").agg(F.count("*").alias("n")).join(targets, "src")

    def plan(pdf: pd.DataFrame) -> pd.DataFrame:
        total, target = int(pdf["source_size"].iloc[0]), float(pdf["target"].iloc[0])
        whole = min(most, int(target // total)) if total else 0
        rest = round(target - whole * total) if total and whole < most else 0
        take = fit_budget(pdf["size"].to_numpy(), pdf["n"].to_numpy(), rest)
        return pd.DataFrame({"src": pdf["src"], "size": pdf["size"], "whole": whole, "extra": take})

    plans = lengths.groupBy("src").applyInPandas(plan, "src string, size long, whole int, extra long")
    # Ranked portions of the documents of each length: taken, not taken, or cut.
    ranked = Window.partitionBy("src", "size").orderBy("portion").rowsBetween(Window.unboundedPreceding, -1)
    portions = sized.groupBy("src", "size", "portion").agg(F.count("*").alias("n"))
    portions = portions.join(plans, ["src", "size"]).withColumn("before", F.coalesce(F.sum("n").over(ranked), F.lit(0)))
    portions = written(portions.select("src", "size", "portion", "whole", (F.col("extra") - F.col("before")).alias("room"), "n"), "portions")
    rows = sized.join(portions, ["src", "size", "portion"])
    cut = (F.col("room") > 0) & (F.col("room") < F.col("n"))
    inside = Window.partitionBy("src", "size", "portion").orderBy("rank", "id", *carry)
    chosen = rows.filter(cut).withColumn("extra", (F.row_number().over(inside) <= F.col("room")).cast("int"))
    others = rows.filter(~cut).withColumn("extra", (F.col("room") > 0).cast("int"))
    out = chosen.unionByName(others).join(targets, "src")
    copies = (F.col("whole") + F.col("extra")).cast("int")
    return out.select(F.col("id").alias(id_col), "size", "source_size", "target", copies.alias("copies"), (F.col("size") * copies).cast("long").alias("taken"), *carry)
