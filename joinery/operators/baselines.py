"""What the refined scan is compared with."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from joinery.functions.storage import settled
from joinery.operators import scoring, topk


def exhaustive(selections: DataFrame, inlined: DataFrame, k: int = 10, norm="l2", weights=scoring.AxisWeights()) -> DataFrame:
    """Every candidate scored, then the K nearest."""
    return topk.best(scoring.score(scoring.points(selections, inlined), norm, weights), k).select("session_id", "rank", "connector_id", "distance")


def unlisted(selections: DataFrame, members: DataFrame, closure: DataFrame, k: int = 10) -> DataFrame:
    """The same answers among connectors of equal importance, without lists; closure has the general components of the selected ones.

    Connectors that have the same members among the general components in question, and as many others, are equally far from
    every session, so the K smallest ids stand for all of them; and the K nearest of such classes hold the K nearest
    connectors. What the request selects, with its general components, is broadcast; no distance is dealt but by session.
    Members (connector_id, component_id) may come in any number of copies; all selected components weigh the same.
    """
    picked = selections.select("session_id", "component_id").distinct()
    above = closure.join(F.broadcast(picked.select(F.col("component_id").alias("special_id")).distinct()), "special_id").groupBy("special_id").agg(F.collect_set(F.struct("penalty", (F.col("special_id") != F.col("general_id")).alias("other"), "general_id")).alias("above"))
    own = above.select(F.col("special_id").alias("component_id"), "above", F.explode("above").alias("g"))
    own = settled(own.select("component_id", "g.general_id", "g.penalty", F.transform(F.filter("above", lambda x: x < F.col("g")), lambda x: x["general_id"]).alias("sooner")), "above")
    met = own.select(F.col("general_id").alias("component_id"), F.col("general_id").alias("reached")).distinct()
    each = members.select("connector_id", "component_id").repartition("connector_id").distinct().join(F.broadcast(met), "component_id", "left")
    whole = each.groupBy("connector_id").agg(F.sort_array(F.collect_set("reached")).alias("reached"), F.count("*").alias("n")).where(F.size("reached") > 0)
    first = F.row_number().over(Window.partitionBy("reached", "n").orderBy("connector_id"))
    classes = whole.withColumn("at", first).where(F.col("at") <= k).groupBy("reached", "n").agg(F.sort_array(F.collect_list("connector_id")).alias("ids"))
    classes = settled(classes.select(F.col("ids")[0].alias("connector_id"), "reached", "n", "ids"), "classes")
    axes = picked.join(own, "component_id").select("session_id", "general_id", "penalty", "sooner")
    rows = classes.drop("ids").repartition("connector_id").select("connector_id", "n", "reached", F.explode("reached").alias("general_id")).join(F.broadcast(axes), "general_id").where(~F.arrays_overlap("reached", "sooner"))
    linked = rows.groupBy("connector_id", "n", "session_id", "general_id").agg(F.count("*").alias("n_linked"), F.sum(F.col("penalty") * F.col("penalty")).alias("s"))
    linked = linked.groupBy("connector_id", "n", "session_id").agg(F.sum("n_linked").alias("n_linked"), F.sum("s").alias("s"), F.count("*").alias("n_own"))
    sizes = F.broadcast(picked.groupBy("session_id").agg(F.count("*").alias("n_selected")))
    d = F.sqrt(F.round("s", scoring.DIGITS) + (F.col("n_selected") - F.col("n_linked")) + (F.col("n") - F.col("n_own")))
    near = topk.best(linked.join(sizes, "session_id").select("session_id", "connector_id", F.round(d, scoring.DIGITS).alias("distance")), k)
    every = near.drop("rank").join(classes.select("connector_id", "ids"), "connector_id").select("session_id", "distance", F.explode("ids").alias("connector_id"))
    return topk.best(every, k).select("session_id", "rank", "connector_id", "distance")


def all_lists(selections: DataFrame, inlined: DataFrame, importance_list: DataFrame, k: int = 10) -> tuple[DataFrame, DataFrame]:
    """(answers, costs) of the scan over every component's list.

    With the safe bound foreign lists add nothing to the cut-off, so a round still proves what the refined scan's
    round proves, but candidates may be seen earlier in a foreign list; the cost counts all lists up to the halt.
    """
    best_any = inlined.groupBy("connector_id").agg(F.min("rank").alias("any_rank"))
    scored = scoring.score(scoring.points(selections, inlined)).join(best_any, "connector_id").withColumn("best_rank", F.least("best_rank", "any_rank"))
    longest = inlined.agg(F.max("rank")).first()[0] or 0
    cut = topk.cutoffs(selections, inlined, importance_list, longest)
    halts = topk.halting(scored, cut, k)
    answers = topk.best(scored.join(halts, "session_id").where(F.least("best_rank", "rank0") <= F.col("halt_round")), k).select("session_id", "rank", "connector_id", "distance")
    lengths = inlined.groupBy("component_id").agg(F.max("rank").alias("n")).groupBy("n").count()  # a row a length
    total = importance_list.agg(F.count("*").alias("g"))
    costs = halts.crossJoin(F.broadcast(lengths)).groupBy("session_id", "halt_round").agg(F.sum(F.least("n", "halt_round") * F.col("count")).alias("c")).crossJoin(F.broadcast(total))
    return answers, costs.select("session_id", "halt_round", (F.col("c") + F.least("halt_round", "g")).alias("cost"))


def restricted(selections: DataFrame, inlined: DataFrame, k: int = 10) -> DataFrame:
    """Foreign members ignored."""
    return exhaustive(selections, inlined, k, weights=scoring.AxisWeights(foreign=0.0))


def by_importance(selections: DataFrame, inlined: DataFrame, k: int = 10) -> DataFrame:
    """Candidates by importance alone."""
    return topk.best(scoring.points(selections, inlined).withColumn("distance", F.col("p0")), k).select("session_id", "rank", "connector_id", "distance")


def by_tightness(selections: DataFrame, inlined: DataFrame, k: int = 10) -> DataFrame:
    """Importance ignored."""
    return exhaustive(selections, inlined, k, weights=scoring.AxisWeights(importance=0.0))


def exact(selections: DataFrame, definitions: DataFrame) -> DataFrame:
    """(session_id, connector_id): connectors that link exactly the selection."""
    sets = selections.groupBy("session_id").agg(F.sort_array(F.collect_set("component_id")).alias("members"))
    return sets.join(definitions.select("connector_id", "members"), "members").select("session_id", "connector_id")


def lucky(answers: DataFrame, inlined: DataFrame) -> DataFrame:
    """(session_id, connector_id, best_rank_any_list): how deep an all-knowing scan of any list would go."""
    best_any = inlined.groupBy("connector_id").agg(F.min("rank").alias("best_rank_any_list"))
    return answers.select("session_id", "connector_id").join(best_any, "connector_id").select("session_id", "connector_id", "best_rank_any_list")


def optimal_cost(lists: dict[int, list[tuple[int, float]]], zero: list[tuple[int, float]], points, selected: list[int], k: int) -> int:
    """The fewest accesses that prove an answer, over all depths of the lists; for tiny instances."""
    names = [0, *selected]
    rows = {n: zero if n == 0 else lists.get(n, []) for n in names}
    every = sorted(d for g in {g for r in rows.values() for g, _ in r} if (d := points(g)) is not None)
    want = every[: min(k, len(every))]
    least = None
    for depths in itertools.product(*(range(len(rows[n]) + 1) for n in names)):
        cost = sum(depths)
        if least is not None and cost >= least:
            continue
        seen = {g for n, d in zip(names, depths, strict=True) for g, _ in rows[n][:d]}
        got = sorted(d for g in seen if (d := points(g)) is not None)[: len(want)]
        if len(got) < len(want) or any(abs(a - b) > 1e-12 for a, b in zip(got, want, strict=True)):
            continue
        value = [(1.0 if n and d == len(rows[n]) else rows[n][d - 1][1] if d else 0.0) for n, d in zip(names, depths, strict=True)]
        if depths[0] == len(zero) or got[-1] <= sum(v * v for v in value) + 1e-12:
            least = cost
    return least or 0


def browse(queries: DataFrame, components: DataFrame) -> DataFrame:
    """(query_id, component_id, matches): components whose names share words with a query; words are joined, not scanned."""
    tokens = lambda c: F.array_distinct(F.filter(F.split(F.lower(c), "[^a-z0-9]+"), lambda w: w != ""))
    q = queries.select("query_id", F.explode(tokens(F.col("text"))).alias("word"))
    c = components.select("component_id", F.explode(tokens(F.col("name"))).alias("word"))
    return q.join(c, "word").groupBy("query_id", "component_id").agg(F.count("*").alias("matches"))
