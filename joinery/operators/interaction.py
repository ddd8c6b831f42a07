"""Preview, adoption, refinement and replay of completion sessions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def wirings(members: DataFrame, items: DataFrame) -> DataFrame:
    """(connector_id, seq, src, src_attr, dst, dst_attr): each member's first output is wired to the next member's first input."""
    first = items.where("attribute IS NOT NULL").groupBy("component_id").agg(F.min(F.when(F.col("direction") == "out", F.col("attribute"))).alias("src_attr"), F.min(F.when(F.col("direction") == "in", F.col("attribute"))).alias("dst_attr"))
    order = Window.partitionBy("connector_id").orderBy("position")
    pairs = members.select("connector_id", F.col("position").cast("long").alias("seq"), F.col("component_id").alias("src"), F.lead("component_id").over(order).alias("dst")).where("dst IS NOT NULL")
    out = pairs.join(first.select(F.col("component_id").alias("src"), "src_attr"), "src", "left").join(first.select(F.col("component_id").alias("dst"), "dst_attr"), "dst", "left")
    return out.select("connector_id", "seq", "src", "src_attr", "dst", "dst_attr")


def _linked(answers: DataFrame, selections: DataFrame, inlined: DataFrame) -> DataFrame:
    """(session_id, connector_id, component_id, stand_in) of the answers' linked components."""
    picked = selections.select("session_id", "component_id").distinct()
    return answers.select("session_id", "connector_id").join(picked, "session_id").join(inlined.select("component_id", "connector_id", "stand_in"), ["component_id", "connector_id"]).select("session_id", "connector_id", "component_id", "stand_in")


def uncovered(answers: DataFrame, selections: DataFrame, inlined: DataFrame, items: DataFrame) -> DataFrame:
    """(session_id, connector_id, component_id, attribute): attributes of linked components that their stand-ins lack."""
    own = items.where("attribute IS NOT NULL").select("component_id", "direction", "relation", "attribute").distinct()
    replaced = _linked(answers, selections, inlined).where("component_id <> stand_in")
    wanted = replaced.join(own, "component_id")
    have = own.withColumnRenamed("component_id", "stand_in")
    return wanted.join(have, ["stand_in", "direction", "relation", "attribute"], "left_anti").select("session_id", "connector_id", "component_id", "attribute")


def introduced(answers: DataFrame, selections: DataFrame, inlined: DataFrame, members: DataFrame) -> DataFrame:
    """(session_id, connector_id, component_id): members that stand in for nothing selected."""
    used = _linked(answers, selections, inlined).select("session_id", "connector_id", F.col("stand_in").alias("component_id"))
    return answers.select("session_id", "connector_id").join(members.select("connector_id", "component_id"), "connector_id").join(used, ["session_id", "connector_id", "component_id"], "left_anti").select("session_id", "connector_id", "component_id")


def missing(answers: DataFrame, selections: DataFrame, inlined: DataFrame) -> DataFrame:
    """(session_id, connector_id, component_id): selected components that an answer leaves out."""
    every = answers.select("session_id", "connector_id").join(selections.select("session_id", "component_id").distinct(), "session_id")
    return every.join(_linked(answers, selections, inlined), ["session_id", "connector_id", "component_id"], "left_anti").select("session_id", "connector_id", "component_id")


def adopt(selections: DataFrame, chosen: DataFrame, members: DataFrame) -> DataFrame:
    """Selections grown by the members of the adopted connectors (session_id, connector_id)."""
    more = chosen.select("session_id", "connector_id").join(members.select("connector_id", "component_id"), "connector_id").select("session_id", "component_id")
    return selections.select("session_id", "component_id").unionByName(more).distinct()


def refine(members: DataFrame, connector_parents: DataFrame, changes: DataFrame, first_id: int = 10**9) -> tuple[DataFrame, DataFrame]:
    """New connectors from old ones: changes (connector_id, old_id, new_id) replace members by heirs.

    The new connector's id is first_id plus the old one's, and it is recorded as a specialisation of it.
    """
    touched = changes.select("connector_id").distinct()
    kept = members.join(touched, "connector_id").join(changes.withColumnRenamed("old_id", "component_id"), ["connector_id", "component_id"], "left")
    new = kept.select((F.col("connector_id") + first_id).alias("connector_id"), F.coalesce("new_id", "component_id").alias("component_id"), "position")
    edges = touched.select((F.col("connector_id") + first_id).alias("child_id"), F.col("connector_id").alias("parent_id"))
    return members.unionByName(new), connector_parents.unionByName(edges)


def turns(picks: DataFrame) -> DataFrame:
    """picks (session_id, turn, component_id) as one selection a turn with all components picked so far: session_id, turn, component_id."""
    first = picks.groupBy("session_id", "component_id").agg(F.min("turn").alias("since"))
    return picks.select("session_id", "turn").distinct().join(first, "session_id").where("since <= turn").select("session_id", "turn", "component_id")


def as_of(events: DataFrame, snapshots: DataFrame, key: str, at: str, since: str, value: str) -> DataFrame:
    """events with the latest snapshot value of their key at or before their time, in one sort and no range join."""
    s = snapshots.select(F.col(key), F.col(since).alias("_t"), F.lit(0).alias("_o"), F.col(value).alias("_v"), F.lit(None).cast(events.select(F.struct("*")).schema[0].dataType).alias("_e"))
    e = events.select(F.col(key), F.col(at).alias("_t"), F.lit(1).alias("_o"), F.lit(None).cast(snapshots.schema[value].dataType).alias("_v"), F.struct("*").alias("_e"))
    last = F.last("_v", ignorenulls=True).over(Window.partitionBy(key).orderBy("_t", "_o").rowsBetween(Window.unboundedPreceding, 0))
    return s.unionByName(e).withColumn("_v", last).where("_o = 1").select("_e.*", F.col("_v").alias(value))
