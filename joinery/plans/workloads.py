"""Selections and experiment workloads."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joinery.operators import baselines, measures, topk
from joinery.plans.index import Index, index


def uniform(spark: SparkSession, n_components: int, sessions: int = 50, n: int = 5) -> DataFrame:
    """n components for each session, by fixed strides."""
    rows = spark.range(sessions).select(F.col("id").alias("session_id"), F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("j"))
    return rows.select("session_id", ((7919 * F.col("session_id") + 104729 * F.col("j")) % n_components).cast("long").alias("component_id")).distinct()


def truth(ix: Index, sessions: int = 50) -> DataFrame:
    """(session_id, connector_id): the connector that an anchored session hides."""
    n = ix.repo.connectors.count()
    spark = ix.repo.connectors.sparkSession
    rows = spark.range(sessions).select(F.col("id").alias("session_id"), ((131 * F.col("id")) % n).alias("ordinal"))
    return rows.join(ix.repo.connectors, "ordinal").select("session_id", "connector_id")


def heirs(ix: Index) -> DataFrame:
    """(component_id, heir): the deepest specialisation of each component, the smallest id of several."""
    deep = ix.closure.join(ix.repo.components.select(F.col("component_id").alias("special_id"), "level"), "special_id")
    return deep.groupBy(F.col("general_id").alias("component_id")).agg(F.min_by("special_id", F.struct(-F.col("level"), "special_id")).alias("heir"))


def anchored(ix: Index, sessions: int = 50, keep: int | None = None) -> DataFrame:
    """Members of hidden connectors, each as its deepest specialisation; the last is dropped where there are more than two, or all but `keep`."""
    m = truth(ix, sessions).join(ix.repo.members, "connector_id").join(ix.repo.connectors.select("connector_id", "n_members"), "connector_id")
    m = m.where(F.col("position") <= keep) if keep else m.where((F.col("n_members") <= 2) | (F.col("position") < F.col("n_members")))
    return m.join(heirs(ix), "component_id").select("session_id", F.col("heir").alias("component_id")).distinct()


def live_picks(spark: SparkSession, sf_dir: str, n_components: int) -> DataFrame:
    """(session_id, turn, component_id) of users' turns in conversations."""
    c = spark.read.parquet(f"{sf_dir}/conversations.parquet").where("role = 'user'").select("conv_id", "turn")
    return c.select(F.col("conv_id").alias("session_id"), "turn", ((31 * F.col("conv_id") + 17 * F.col("turn")) % n_components).alias("component_id"))


def timing(spark: SparkSession, sf_dir: str, sizes: list[int], ks: list[int], complexity: int = 5, depth: int = 5, n: int = 5, sessions: int = 100, repeats: int = 3, width: int = 1) -> list[dict]:
    """Seconds of a batch of sessions, and per session, for each repository size and K."""
    out = []
    for size in sizes:
        ix = index(spark, sf_dir, complexity=complexity, depth=depth, width=width, n_components=size)
        picked = uniform(spark, size, sessions, n)
        for k in ks:
            got = measures.timed(lambda k=k, ix=ix, picked=picked: baselines.exhaustive(picked, ix.inlined, k).write.format("noop").mode("overwrite").save(), repeats)
            out.append({"components": size, "k": k, "n": n, "complexity": complexity, "depth": depth, "sessions": sessions, **got, "ms_per_session": 1000 * got["mean_s"] / sessions})
    return out


def single(ix: Index, spark: SparkSession, n_components: int, k: int = 20, n: int = 5) -> float:
    """Seconds of one request by the refined scan."""
    began = time.perf_counter()
    answers, _ = topk.refined(uniform(spark, n_components, 1, n), ix.inlined, ix.importance_list, ix.definitions, ix.closure, k, lengths=ix.lengths)
    answers.collect()
    return time.perf_counter() - began


def adversarial(kind: str) -> dict:
    """Small instances for replay(): lists, zero, points, selected.

    "foreign_bound": cut-offs raised by foreign lists stop too early. "late_answer": the answer is first in a foreign
    list and last in the selected ones. "perfect_after": a perfect connector just past where others stopped.
    """
    if kind == "foreign_bound":
        selected, lists = [1, 2], {}
        members = {100 + j: {1, 2, 10 + 2 * j, 11 + 2 * j} for j in range(5)} | {200: {1, 2}}
        p0 = {100 + j: 0.01 * j for j in range(5)} | {200: 1.0}
        for m in [1, 2, *range(10, 20)]:
            lists[m] = [(g, 0.0) for g in sorted(members) if m in members[g]]
        for m in range(20, 30):
            lists[m] = [(g, 0.5) for g in sorted(members) if m - 10 in members[g]]
    elif kind == "late_answer":
        selected = [1, 2]
        members = {g: {1, 2, 50 + g} for g in range(1, 9)} | {9: {1, 2}}
        p0 = dict.fromkeys(members, 0.5)
        lists = {1: [(g, 0.0) for g in sorted(members)], 2: [(g, 0.0) for g in sorted(members)], 3: [(9, 0.0)]}
    elif kind == "perfect_after":
        selected = [1, 2]
        members = {g: {1, 60 + g} for g in range(1, 6)} | {6: {1, 2}}
        p0 = {g: 0.1 * g for g in members}
        lists = {1: [(g, 0.0) for g in sorted(members)], 2: [(6, 0.0)]}
    else:
        raise ValueError(kind)
    zero = sorted(p0.items(), key=lambda x: (x[1], x[0]))

    def points(g: int) -> float | None:
        own = {m: dict(lists[m]).get(g) for m in selected}
        if all(v is None for v in own.values()):
            return None
        return p0[g] ** 2 + sum(1.0 if v is None else v * v for v in own.values()) + len(members[g] - set(selected))

    return {"lists": lists, "zero": zero, "points": points, "selected": selected}
