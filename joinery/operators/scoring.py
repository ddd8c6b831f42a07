"""Distances of candidate connectors from the ideal one.

A connector's point has its inverted importance, a penalty for each selected component (1 if it is not linked) and 1
for each foreign member, so four numbers and counts stand for the whole vector.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

DIGITS = 9


@dataclass(frozen=True)
class AxisWeights:
    """Scales of the axes; selections may carry a weight column for their own axes."""

    importance: float = 1.0
    missing: float = 1.0
    foreign: float = 1.0


def candidates(selections: DataFrame, inlined: DataFrame) -> DataFrame:
    """One row per session, selected component and connector that reaches it."""
    picked = selections.select("session_id", "component_id", weight(selections).alias("weight")).dropDuplicates(["session_id", "component_id"])
    return picked.join(inlined, "component_id")


def weight(selections: DataFrame) -> Column:
    return F.col("weight") if "weight" in selections.columns else F.lit(1.0)


def selected(selections: DataFrame) -> DataFrame:
    """(session_id, n_selected, total weights by power) of each session."""
    one = selections.select("session_id", "component_id", weight(selections).alias("weight")).dropDuplicates(["session_id", "component_id"])
    return one.groupBy("session_id").agg(F.count("*").alias("n_selected"), F.sum("weight").alias("w1"), F.sum(F.col("weight") * F.col("weight")).alias("w2"), F.max("weight").alias("wmax"))


def points(selections: DataFrame, inlined: DataFrame) -> DataFrame:
    """Per session and candidate: sums over linked axes, the numbers of unlinked and foreign ones, p0.

    The sum of weights of linked axes lets the unlinked ones follow by subtraction. Partial sums are made before the
    one shuffle by session and connector.
    """
    w, p = F.col("weight"), F.col("penalty")
    own = candidates(selections, inlined).groupBy("session_id", "connector_id").agg(
        F.first("p0").alias("p0"), F.first("rank0").alias("rank0"), F.min("rank").alias("best_rank"), F.count("*").alias("n_linked"),
        F.sum(w * p).alias("sum_penalty"), F.sum(w * p * w * p).alias("sum_sq_penalty"), F.max(w * p).alias("max_penalty"),
        F.sum(w).alias("l1"), F.sum(w * w).alias("l2"),
        F.map_from_entries(F.collect_list(F.struct("component_id", "penalty"))).alias("user_axes"),
        F.array_except(F.first("members"), F.collect_set("stand_in")).alias("foreign_members"),
    )
    sizes = selected(selections)
    out = own.join(sizes, "session_id")
    return out.select("session_id", "connector_id", "p0", "rank0", "best_rank", "n_linked", F.round("sum_sq_penalty", DIGITS).alias("sum_sq_penalty"), "sum_penalty", "max_penalty", (F.col("n_selected") - F.col("n_linked")).alias("n_unlinked"), F.size("foreign_members").cast("long").alias("n_foreign"), (F.col("w1") - F.col("l1")).alias("unlinked_w1"), (F.col("w2") - F.col("l2")).alias("unlinked_w2"), "wmax", "user_axes", "foreign_members")


def distance(norm: str | tuple[str, float] = "l2", weights: AxisWeights = AxisWeights()) -> Column:
    """The distance of a row of points(); norm: l1, l2, linf or ("lp", p), all monotonic."""
    i, m, f = weights.importance, weights.missing, weights.foreign
    p0 = F.col("p0") * i
    if norm == "l2":
        d = F.sqrt(p0 * p0 + F.col("sum_sq_penalty") + m * m * F.col("unlinked_w2") + f * f * F.col("n_foreign"))
    elif norm == "l1":
        d = p0 + F.col("sum_penalty") + m * F.col("unlinked_w1") + f * F.col("n_foreign")
    elif norm == "linf":
        d = F.greatest(p0, F.col("max_penalty"), F.when(F.col("n_unlinked") > 0, m * F.col("wmax")).otherwise(0.0), F.when(F.col("n_foreign") > 0, F.lit(f)).otherwise(0.0))
    elif isinstance(norm, tuple) and norm[0] == "lp":
        p = float(norm[1])
        axes = F.aggregate(F.map_values("user_axes"), F.lit(0.0), lambda s, x: s + F.pow(x, F.lit(p)))
        d = F.pow(F.pow(p0, F.lit(p)) + axes + m**p * F.col("n_unlinked") + f**p * F.col("n_foreign"), F.lit(1 / p))
    else:
        raise ValueError(norm)
    return F.round(d, DIGITS)


def score(pts: DataFrame, norm="l2", weights: AxisWeights = AxisWeights()) -> DataFrame:
    """points with distance and score = 1 / (1 + distance)."""
    return pts.withColumn("distance", distance(norm, weights)).withColumn("score", F.round(1 / (1 + F.col("distance")), DIGITS))


def dominance(scored: DataFrame, restricted: bool = False) -> DataFrame:
    """(session_id, n): pairs of candidates where one is no worse on every axis and yet farther.

    Over all axes this never happens; over the user's axes and importance alone it does, because foreign members are
    not among them. Pairs are compared within a session, so this is for a few sessions.
    """
    a = scored.select("session_id", F.col("connector_id").alias("ca"), F.col("p0").alias("pa"), F.col("user_axes").alias("ua"), F.col("foreign_members").alias("fa"), F.col("distance").alias("da"))
    b = scored.select("session_id", F.col("connector_id").alias("cb"), F.col("p0").alias("pb"), F.col("user_axes").alias("ub"), F.col("foreign_members").alias("fb"), F.col("distance").alias("db"))
    pairs = a.join(b, "session_id").where("ca <> cb AND da > db AND pa <= pb")
    # an axis missing from the map is 1 there
    no_worse = F.expr("forall(map_keys(ub), k -> ua[k] <= ub[k])")
    wider = F.expr("size(array_except(fa, fb)) = 0")
    bad = pairs.where(no_worse if restricted else no_worse & wider)
    return scored.select("session_id").distinct().join(bad.groupBy("session_id").count(), "session_id", "left").select("session_id", F.coalesce("count", F.lit(0)).alias("n"))
