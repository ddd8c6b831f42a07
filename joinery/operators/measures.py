"""Costs of a scan and agreement of rankings."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import mean

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def depths(selections: DataFrame, inlined: DataFrame, importance_list: DataFrame, halts: DataFrame) -> DataFrame:
    """(session_id, list_id, depth): entries read from each list; the importance list is -1."""
    lengths = inlined.groupBy("component_id").agg(F.max("rank").alias("length"))
    own = selections.select("session_id", "component_id").distinct().join(lengths, "component_id", "left").join(halts.select("session_id", "halt_round"), "session_id").select("session_id", F.col("component_id").alias("list_id"), F.least("halt_round", F.coalesce("length", F.lit(0))).alias("depth"))
    total = importance_list.agg(F.count("*").alias("g"))  # one row
    zero = halts.crossJoin(F.broadcast(total)).select("session_id", F.lit(-1).cast("long").alias("list_id"), F.least("halt_round", "g").alias("depth"))
    return own.unionByName(zero)


def cost(read: DataFrame) -> DataFrame:
    """(session_id, cost, n_lists, max_depth); look-ups of definitions are not counted."""
    return read.groupBy("session_id").agg(F.sum("depth").alias("cost"), F.count("*").alias("n_lists"), F.max("depth").alias("max_depth"))


def ratio(read: DataFrame) -> DataFrame:
    """(session_id, ratio, bound): cost over the deepest list, never more than the number of lists n + 1."""
    return cost(read).select("session_id", F.round(F.col("cost") / F.col("max_depth"), 6).alias("ratio"), F.col("n_lists").alias("bound"))


def read_share(read: DataFrame, selections: DataFrame, inlined: DataFrame, importance_list: DataFrame) -> DataFrame:
    """(session_id, share): cost over the full lengths of the selected lists and of the importance list."""
    lengths = inlined.groupBy("component_id").agg(F.max("rank").alias("length"))
    full = selections.select("session_id", "component_id").distinct().join(lengths, "component_id").groupBy("session_id").agg(F.sum("length").alias("full"))
    total = importance_list.agg(F.count("*").alias("g"))
    return cost(read).join(full, "session_id").crossJoin(F.broadcast(total)).select("session_id", F.round(F.col("cost") / (F.col("full") + F.col("g")), 6).alias("share"))


def timed(run: Callable[[], object], repeats: int = 10) -> dict[str, float]:
    """Mean seconds of some runs and the largest relative deviation from it."""
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        run()
        took.append(time.perf_counter() - began)
    return {"mean_s": mean(took), "max_deviation": max(abs(t - mean(took)) for t in took) / mean(took)}


def spearman(a: DataFrame, b: DataFrame, k: int = 10) -> DataFrame:
    """(session_id, rho) of two rankings (session_id, connector_id, rank) of at most k: one item absent from a list takes rank k + 1.

    The closed formula over the union of both lists; a union of one item agrees fully.
    """
    x = a.where(F.col("rank") <= k).select("session_id", "connector_id", F.col("rank").alias("ra"))
    y = b.where(F.col("rank") <= k).select("session_id", "connector_id", F.col("rank").alias("rb"))
    d = F.coalesce("ra", F.lit(k + 1)) - F.coalesce("rb", F.lit(k + 1))
    sums = x.join(y, ["session_id", "connector_id"], "full").groupBy("session_id").agg(F.sum(d * d).alias("s"), F.count("*").alias("n"))
    rho = F.when(F.col("n") < 2, 1.0).otherwise(1 - 6 * F.col("s") / (F.col("n") * (F.col("n") * F.col("n") - 1)))
    return sums.select("session_id", F.round(rho, 6).alias("rho"))


def summary(rho: DataFrame, by: list[str]) -> DataFrame:
    return rho.groupBy(*by).agg(F.round(F.avg("rho"), 6).alias("avg_rho"), F.min("rho").alias("min_rho"), F.max("rho").alias("max_rho"))


def adoption(answers: DataFrame, truth: DataFrame, ks: list[int]) -> DataFrame:
    """(k, hit_share): sessions whose true connector (session_id, connector_id) is among the first k."""
    hits = truth.join(answers.select("session_id", "connector_id", "rank"), ["session_id", "connector_id"], "left")
    shares = [F.struct(F.lit(k).alias("k"), F.round(F.avg((F.coalesce("rank", F.lit(1 << 30)) <= k).cast("double")), 6).alias("hit_share")) for k in ks]
    return hits.agg(F.array(*shares).alias("x")).select(F.explode("x").alias("x")).select("x.*")


def slot_overlap(a: DataFrame, b: DataFrame, half: int = 5) -> DataFrame:
    """(session_id, first_half, second_half): items that both rankings have in ranks 1..half, and in the next half."""
    slot = lambda df, c: df.where(F.col("rank") <= 2 * half).select("session_id", "connector_id", (F.col("rank") > half).alias(c))
    both = slot(a, "sa").join(slot(b, "sb"), ["session_id", "connector_id"], "left").groupBy("session_id")
    count = lambda second: F.sum(((F.col("sa") == second) & F.coalesce(F.col("sb") == second, F.lit(False))).cast("long"))
    return both.agg(count(False).alias("first_half"), count(True).alias("second_half"))


def replacements(found: DataFrame, answers: DataFrame) -> DataFrame:
    """(session_id, n_new, slots): found items (session_id, connector_id, rank) that an answer lacks, and their ranks."""
    new = found.join(answers.select("session_id", "connector_id"), ["session_id", "connector_id"], "left_anti").groupBy("session_id").agg(F.count("*").alias("n_new"), F.concat_ws(",", F.sort_array(F.collect_list("rank"))).alias("slots"))
    return found.select("session_id").distinct().join(new, "session_id", "left").select("session_id", F.coalesce("n_new", F.lit(0)).alias("n_new"), F.coalesce("slots", F.lit("")).alias("slots"))


def steps_saved(wirings: DataFrame, steps: int = 6) -> DataFrame:
    """(connector_id, wirings, saved): manual steps for all wirings of a connector against a single action."""
    return wirings.groupBy("connector_id").agg(F.count("*").alias("wirings")).withColumn("saved", steps * F.col("wirings") - 1)


def profile(components: DataFrame, connectors: DataFrame, members: DataFrame) -> DataFrame:
    """(metric, value) of a repository."""
    c = components.agg(F.count("*").alias("n"), F.countDistinct("category").alias("k"), F.max("level").alias("d")).first()
    g = connectors.count()
    sizes = members.groupBy("connector_id").count().agg(F.min("count").alias("lo"), F.max("count").alias("hi"), F.avg("count").alias("m")).first()
    unused = components.join(members, "component_id", "left_anti").count()
    rows = [("components", c.n), ("categories", c.k), ("depth", c.d), ("connectors", g), ("ratio", round(g / c.n, 6)), ("members_min", sizes.lo), ("members_max", sizes.hi), ("members_mean", round(sizes.m, 6)), ("unused_components", unused)]
    return components.sparkSession.createDataFrame([(k, float(v)) for k, v in rows], "metric string, value double")


def slots(answers: DataFrame) -> DataFrame:
    """answers with the gap to the next distance, percent rank and halves of the list."""
    w = Window.partitionBy("session_id").orderBy("distance", "connector_id")
    return answers.withColumn("gap", F.round(F.lead("distance").over(w) - F.col("distance"), 9)).withColumn("percent", F.round(F.percent_rank().over(w), 6)).withColumn("half", F.ntile(2).over(w)).withColumn("dense", F.dense_rank().over(Window.partitionBy("session_id").orderBy("distance")))


def approximate_profile(components: DataFrame, lists: DataFrame) -> DataFrame:
    """(n_components, n_lists, length_p50, length_p95) by sketches, for repositories too large for exact counts."""
    sizes = lists.groupBy("component_id").agg(F.count("*").alias("n"))
    q = sizes.agg(F.count("*").alias("n_lists"), F.percentile_approx("n", [0.5, 0.95], 1000).alias("q"))
    return components.agg(F.approx_count_distinct("component_id", 0.02).alias("n_components")).crossJoin(F.broadcast(q)).select("n_components", "n_lists", F.col("q")[0].alias("length_p50"), F.col("q")[1].alias("length_p95"))
