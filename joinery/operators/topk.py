"""Top-K completion: the refined scan as set-wise plans, its replay by single accesses, and the scan of all lists.

The refined scan reads the lists of the selected components and the importance list in step. Stated over sets: the
cut-off of a round is the distance of a point made of the coordinates at that rank; a candidate is ready in the first
round that has both seen it and pushed the cut-off up to its distance; the scan halts when K candidates are ready.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Callable
from functools import reduce

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from joinery.functions.storage import settled
from joinery.operators import lists as li
from joinery.operators import scoring

DIGITS = 9


def best(scored: DataFrame, k: int | str = 10, by: str = "distance") -> DataFrame:
    """The K nearest of each session, ties by connector id; k may name a column."""
    rank = F.row_number().over(Window.partitionBy("session_id").orderBy(by, "connector_id"))
    return scored.withColumn("rank", rank).where(F.col("rank") <= (F.col(k) if isinstance(k, str) else k))


def cutoffs(selections: DataFrame, inlined: DataFrame, importance_list: DataFrame, upto: int, weights=scoring.AxisWeights(), ids: list[int] | None = None) -> DataFrame:
    """(session_id, r, cutoff2): squared cut-off of each round up to the longest penalty list or `upto`.

    A list that has ended counts 1 (times its weight), which is what is left after subtracting those still read.
    """
    rows = scoring.candidates(selections, li.prefix(inlined, ids, upto))
    w, p = F.col("weight"), F.col("penalty")
    at = rows.groupBy("session_id", F.col("rank").alias("r")).agg(F.sum(w * w * p * p).alias("s"), F.sum(w * w).alias("l2"))
    first = importance_list.where(F.col("rank0") <= upto).select(F.col("rank0").alias("r"), "p0")
    m, i = weights.missing, weights.importance
    # beyond the end of the importance list every connector has been seen, and its last value stays
    out = at.join(scoring.selected(selections).select("session_id", "w2"), "session_id").join(first, "r", "left")
    last = F.last("p0", ignorenulls=True).over(Window.partitionBy("session_id").orderBy("r"))
    return out.select("session_id", "r", F.round(i * i * last * last + F.col("s") + m * m * (F.col("w2") - F.col("l2")), DIGITS).alias("cutoff2"))


def halting(scored: DataFrame, cut: DataFrame, k: int, tie_policy: str = "strict") -> DataFrame:
    """(session_id, halt_round, cap): the K-th smallest ready round, no later than the last round.

    Candidates and cut-offs of a session are put in one descending order; the smallest round passed so far is the
    first whose cut-off reaches a candidate's distance.
    """
    strict = tie_policy == "strict"
    d2 = F.round(F.col("distance") * F.col("distance"), DIGITS - 1)
    c = scored.select("session_id", d2.alias("v"), F.lit(None).cast("long").alias("r"), F.col("connector_id"), F.least("best_rank", "rank0").alias("seen"))
    t = cut.select("session_id", F.round("cutoff2", DIGITS - 1).alias("v"), "r", F.lit(None).cast("long").alias("connector_id"), F.lit(None).cast("long").alias("seen"))
    # at equal values a cut-off comes first if it suffices
    order = [F.col("v").desc(), (F.col("r").isNotNull() if strict else F.col("r").isNull()).asc()]
    passed = F.min("r").over(Window.partitionBy("session_id").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))
    ready = c.unionByName(t).withColumn("reach", passed).where("connector_id IS NOT NULL").withColumn("ready", F.greatest("seen", F.coalesce("reach", F.lit(1 << 60))))
    nth = ready.withColumn("n", F.row_number().over(Window.partitionBy("session_id").orderBy("ready", "connector_id"))).where(F.col("n") == k).select("session_id", F.col("ready").alias("kth"))
    caps = cut.groupBy("session_id").agg(F.max("r").alias("cap"))
    return caps.join(nth, "session_id", "left").select("session_id", F.least("cap", F.coalesce("kth", "cap")).alias("halt_round"), "cap")


#: Requests of so few picks are named in the plan: scans skip what other components' lists hold, and their answers, K a
#: session, come to the driver.
NAMED = 1_000


def _facts(pending: DataFrame, closure: DataFrame, lengths: DataFrame) -> DataFrame:
    """(session_id, picks, ups, longest): each session's picks with weights, their ancestors, and its longest list."""
    above = pending.join(closure.select(F.col("special_id").alias("component_id"), "general_id", "penalty"), "component_id", "left").join(lengths, "component_id", "left")
    return above.groupBy("session_id").agg(
        F.expr("collect_set(struct(component_id, weight)) AS picks"),
        F.expr("collect_list(struct(penalty, component_id <> general_id AS other, general_id, component_id)) AS ups"),
        F.expr("max(length) AS longest"),
    )


def _prefixed(pending: DataFrame, ids: list[int] | None, facts: DataFrame, inlined: DataFrame, importance_list: DataFrame, definitions: DataFrame, upto: int, k: int, weights, tie_policy: str) -> DataFrame:
    """(session_id, halt_round, longest, finished, rank, connector_id, distance) of a scan of the lists up to a rank.

    Every entry read counts twice, for its connector (kind 0) and for its rank's cut-off (kind 1). Entries are dealt by
    session once; all that follows is windows over a session. A connector's distance is found in its row, where each
    pick is met by its nearest ancestor among the members. A session has one row with a null rank beside its answers.
    """
    rows = pending.join(li.prefix(inlined, ids, upto), "component_id").selectExpr("session_id", "connector_id", "rank", "weight", "penalty", "members", "p0", "rank0")
    # connectors early in the importance list that are linked from further down in the penalty lists
    reached = facts.selectExpr("session_id", "explode(array_distinct(ups.general_id)) AS general_id")
    early = definitions.where(F.col("rank0") <= upto).selectExpr("*", "explode(members) AS general_id").join(reached, "general_id")
    early = early.selectExpr("session_id", "connector_id", "CAST(NULL AS LONG) AS rank", "0D AS weight", "0D AS penalty", "members", "p0", "rank0")
    twice = rows.union(early).selectExpr("*", "explode(if(rank IS NULL, array(0), array(0, 1))) AS kind").selectExpr("*", "if(kind = 0, connector_id, rank) AS key")
    met = twice.repartition("session_id").groupBy("session_id", "kind", "key").agg(
        F.expr("min(rank) AS best_rank"), *(F.expr(f"first(if(kind = 0, {c}, NULL)) AS {c}") for c in ("members", "p0", "rank0")),
        F.expr("sum(weight * weight * penalty * penalty) AS s"), F.expr("sum(weight * weight) AS l2"),
    )
    first = importance_list.where(F.col("rank0") <= upto).selectExpr("1 AS kind", "rank0 AS key", "p0 AS first")
    i, m, f = (repr(float(x)) + "D" for x in (weights.importance, weights.missing, weights.foreign))
    total = lambda column, term: f"aggregate({column}, 0D, (t, x) -> t + {term})"
    # beyond the end of the importance list every connector has been seen, and its last value stays
    at = met.join(facts, "session_id").join(first, ["kind", "key"], "left").selectExpr(
        "*", total("picks", "x.weight * x.weight") + " AS w2", "filter(ups, u -> array_contains(members, u.general_id)) AS near",
        "last(first, true) OVER (PARTITION BY session_id ORDER BY kind, key) AS last",
    )
    at = at.selectExpr("*", "filter(transform(picks, x -> struct(x.weight, array_min(filter(near, u -> u.component_id = x.component_id)) AS u)), x -> x.u IS NOT NULL) AS linked")
    sums = f"round({total('linked', 'x.weight * x.weight * x.u.penalty * x.u.penalty')}, {DIGITS})"
    foreign = "size(array_except(members, transform(linked, x -> x.u.general_id)))"
    distance = f"round(sqrt({i} * {i} * p0 * p0 + {sums} + {m} * {m} * (w2 - {total('linked', 'x.weight * x.weight')}) + {f} * {f} * {foreign}), {DIGITS})"
    at = at.selectExpr("session_id", "kind", "key", "longest", "least(best_rank, rank0) AS seen", f"if(kind = 0, {distance}, NULL) AS distance", f"if(kind = 1, round({i} * {i} * last * last + s + {m} * {m} * (w2 - l2), {DIGITS}), NULL) AS cutoff2")
    # at equal values a cut-off comes first if it suffices
    tie = "ASC" if tie_policy == "strict" else "DESC"
    at = at.selectExpr("*", f"round(if(kind = 0, distance * distance, cutoff2), {DIGITS - 1}) AS v")
    at = at.selectExpr("*", f"min(if(kind = 1, key, NULL)) OVER (PARTITION BY session_id ORDER BY v DESC, kind {tie} ROWS UNBOUNDED PRECEDING) AS reach")
    at = at.selectExpr("*", f"if(kind = 0, greatest(seen, coalesce(reach, {1 << 60}L)), NULL) AS ready")
    at = at.selectExpr("*", "row_number() OVER (PARTITION BY session_id ORDER BY kind, ready, key) AS n")
    at = at.selectExpr("*", "max(if(kind = 1, key, NULL)) OVER (PARTITION BY session_id) AS cap", f"max(if(kind = 0 AND n = {k}, ready, NULL)) OVER (PARTITION BY session_id) AS kth")
    # a session is finished if K candidates are ready within the prefix or its lists end there
    at = at.where("cap IS NOT NULL AND longest IS NOT NULL").selectExpr("*", "least(cap, coalesce(kth, cap)) AS halt_round")
    at = at.selectExpr("*", f"longest <= {upto} OR halt_round < cap AS finished").selectExpr("*", "kind = 0 AND finished AND seen <= halt_round AS good")
    at = at.selectExpr("*", "row_number() OVER (PARTITION BY session_id ORDER BY good DESC, distance, key) AS place").selectExpr("*", f"good AND place <= {k} AS answer")
    return at.where("answer OR kind = 1 AND key = cap").selectExpr("session_id", "halt_round", "longest", "finished", *(f"if(answer, {c}, NULL) AS {n}" for c, n in (("place", "rank"), ("key", "connector_id"), ("distance", "distance"))))


def _local(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    """Rows of the driver as a relation whose size the plan knows."""
    return spark.createDataFrame(pa.Table.from_pylist([r.asDict() for r in rows], to_arrow_schema(StructType.fromDDL(schema))))


def refined(selections: DataFrame, inlined: DataFrame, importance_list: DataFrame, definitions: DataFrame, closure: DataFrame, k: int = 10, weights=scoring.AxisWeights(), tie_policy: str = "strict", first_block: int = 255, lengths: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(answers, runs): the K nearest connectors of each session and its halting round, reading list prefixes only.

    Prefixes double until every session halts within what has been read; only unfinished sessions read on. A
    connector met in one list is scored in its own row, from its members and the picks' ancestors. Each round is one
    plan; its rows come to the driver for requests of at most NAMED picks and are written to the shared folder beyond.
    lengths: (component_id, length), kept beside the lists. A round's fixed cost outweighs some hundred rows of a list,
    so the first prefix has first_block of them.
    """
    spark = selections.sparkSession
    lengths = li.lengths(inlined) if lengths is None else lengths
    pending = selections.select("session_id", "component_id", scoring.weight(selections).alias("weight")).dropDuplicates(["session_id", "component_id"])
    picks = pending.limit(NAMED + 1).collect()
    few = len(picks) <= NAMED
    state, shape = [], "session_id long, halt_round long, longest long, finished boolean, rank int, connector_id long, distance double"
    upto = first_block
    while True:
        ids = sorted({r["component_id"] for r in picks if r["component_id"] is not None}) if few else None
        if few:
            pending = _local(spark, picks, "session_id long, component_id long, weight double")
        only = lambda df, column: df.where(li.among(column, ids)) if few else df
        facts = _facts(pending, only(closure, "special_id"), only(lengths, "component_id"))
        both = _prefixed(pending, ids, facts, inlined, importance_list, definitions, upto, k, weights, tie_policy)
        if few:
            rows = both.collect()
            state += [r for r in rows if r["finished"]]
            more = {r["session_id"] for r in rows if not r["finished"]}
            picks = [r for r in picks if r["session_id"] in more]
            ended = not picks
        else:
            both = settled(both, "round")
            state.append(both.where("finished"))
            left = both.where("NOT finished").select("session_id").distinct()
            ended = left.isEmpty()
            if not ended:
                pending = settled(pending.join(left, "session_id", "left_semi"), "selections")
        if ended:
            break
        upto = 2 * upto + 1
    every = _local(spark, state, shape) if few else reduce(DataFrame.unionByName, state)
    answers = every.where("connector_id IS NOT NULL").select("session_id", "rank", "connector_id", "distance")
    return answers, every.select("session_id", "halt_round", F.col("longest").alias("cap")).distinct()


def termination(answers: DataFrame) -> DataFrame:
    """(session_id, k, score): the last score of each session's answer."""
    last = answers.groupBy("session_id").agg(F.max_by(F.struct("rank", "distance"), "rank").alias("x"))
    return last.select("session_id", F.col("x.rank").cast("long").alias("k"), F.round(1 / (1 + F.col("x.distance")), DIGITS).alias("score"))


def certificate(answers: DataFrame, runs: DataFrame, scored: DataFrame) -> DataFrame:
    """(session_id, n_better): candidates outside an answer that beat its last distance; 0 for a safe answer."""
    last = answers.groupBy("session_id").agg(F.max("distance").alias("last"))
    rest = scored.join(answers.select("session_id", "connector_id"), ["session_id", "connector_id"], "left_anti").join(last, "session_id").where("distance < last - 1e-9")
    return runs.select("session_id").join(rest.groupBy("session_id").count(), "session_id", "left").select("session_id", F.coalesce("count", F.lit(0)).alias("n_better"))


def federated(scored: DataFrame, directory_of: DataFrame, k: int = 10) -> DataFrame:
    """Each directory answers by itself; the merged local answers give the global one."""
    local = scored.join(directory_of, "connector_id")
    within = F.row_number().over(Window.partitionBy("directory", "session_id").orderBy("distance", "connector_id"))
    return best(local.withColumn("local_rank", within).where(F.col("local_rank") <= k), k).select("session_id", "rank", "connector_id", "distance", "directory")


# ---------------------------------------------------------------- single accesses, for small instances


def replay(lists: dict[int, list[tuple[int, float]]], zero: list[tuple[int, float]], points: Callable[[int], float | None], selected: list[int], k: int, *, all_lists: bool = False, init: str = "zero", granularity: str = "access", tie_policy: str = "scores", order: str = "round_robin", bound: str = "safe") -> dict:
    """A scan entry by entry over lists of (connector, coordinate) and the importance list `zero`.

    points gives a connector's squared distance, or None if it links nothing selected. Options: init "as_printed"
    starts cut-offs at infinity; order "greedy" reads the list whose cut-off is smallest; bound "as_printed" lets
    foreign lists raise the cut-off, which is unsafe. Returns answer, accesses, depths, halted and the trace.
    """
    names: list = [0, *(sorted(lists) if all_lists else selected)]
    rows = {n: zero if n == 0 else lists.get(n, []) for n in names}
    start = math.inf if init == "as_printed" else 0.0
    value, depth, found, queue, trace = dict.fromkeys(names, start), dict.fromkeys(names, 0), {}, [], []
    own = set(selected)
    if init == "zero":
        value |= {n: 1.0 for n in names if n in own and not rows[n]}

    def cutoff() -> float:
        return sum(v * v for n, v in value.items() if n == 0 or n in own or bound == "as_printed")

    def full() -> bool:
        if len(queue) < k:
            return False
        kth = -queue[0][0]
        return kth < cutoff() - 1e-12 if tie_policy == "strict" else kth <= cutoff() + 1e-12

    turn = 0
    while any(depth[n] < len(rows[n]) for n in names) and depth[0] < len(zero):
        if (granularity == "access" or turn % len(names) == 0) and turn and full():
            break
        left = [n for n in names if depth[n] < len(rows[n])]
        if order == "greedy":
            n = min(left, key=lambda x: (value[x], names.index(x)))
        else:
            n = names[turn % len(names)]
            turn += 1
            if n not in left:
                value[n] = 1.0 if n in own and init == "zero" else value[n]
                continue
        if order == "greedy":
            turn += 1
        g, w = rows[n][depth[n]]
        depth[n] += 1
        value[n] = w
        if order == "greedy" and depth[n] == len(rows[n]) and n in own and init == "zero":
            value[n] = 1.0
        if g not in found:
            found[g] = points(g)
            if found[g] is not None:
                heapq.heappush(queue, (-found[g], -g))
                if len(queue) > k:
                    heapq.heappop(queue)
        trace.append((len(trace) + 1, n, depth[n], g, w, cutoff()))
    answer = sorted((-d, -g) for d, g in queue)
    return {"answer": [(g, math.sqrt(d)) for d, g in answer], "accesses": sum(depth.values()), "depths": depth, "halted": full(), "trace": trace}


def traces(selections: DataFrame, inlined: DataFrame, importance_list: DataFrame, scored: DataFrame, k: int = 3) -> DataFrame:
    """What replay() traces with its default options, session by session, stated over sets.

    Turns go round the importance list and the selected components' lists; a list that has ended takes its turn without an
    access and counts 1. Cut-offs never fall, so a candidate is ready at the first turn that has both seen it and passed its
    distance, and the scan halts at the K-th ready one. Only rounds up to the longest selected list are worked out turn
    by turn; beyond them every access is the importance list's, with a cut-off of its own coordinate alone. One row a
    session is broadcast.
    """
    total = importance_list.agg(F.max("rank0")).first()[0] or 0
    picked = scoring.candidates(selections, inlined).select("session_id", (F.col("component_id") + 1).alias("list_id"), F.col("rank").alias("r"), "connector_id", "rank0", F.col("penalty").alias("v"))
    ends = settled(picked.groupBy("session_id", "list_id").agg(F.max("r").alias("len")).withColumn("j", F.row_number().over(Window.partitionBy("session_id").orderBy("list_id"))), "ends")
    sizes = ends.groupBy("session_id").agg(F.transform(F.sort_array(F.collect_list(F.struct("j", "len"))), lambda x: x["len"]).alias("lens"), F.max("len").alias("longest"), F.sum("len").alias("n_own_rows"))
    shape = selections.select("session_id").distinct().join(sizes, "session_id", "left").select("session_id", F.coalesce("lens", F.array().cast("array<bigint>")).alias("lens"), F.least(F.coalesce("longest", F.lit(0)) + 1, F.lit(total)).alias("last"), F.coalesce("n_own_rows", F.lit(0)).alias("n_own_rows"))
    shape = settled(shape.withColumn("n_own", F.size("lens").cast("long")), "shape")
    turn = (F.col("r") - 1) * (F.col("n_own") + 1) + F.col("j")

    # the rounds up to the longest selected list: a row a turn, without a connector where the list has ended
    own = settled(picked.join(ends.drop("len"), ["session_id", "list_id"]), "own")
    cells = own.join(F.broadcast(shape.select("session_id", "last")), "session_id").where("r <= last").select("session_id", "j", "list_id", "r", "connector_id", "v")
    over = ends.join(F.broadcast(shape.select("session_id", "last")), "session_id").where("len < last").select("session_id", "j", "list_id", F.explode(F.sequence(F.col("len") + 1, F.col("last"))).alias("r"), F.lit(None).cast("long").alias("connector_id"), F.lit(1.0).alias("v"))
    longest = shape.agg(F.max("last")).first()[0] or 0
    zero = importance_list.where(F.col("rank0") <= longest).crossJoin(F.broadcast(shape.select("session_id", "last"))).where("rank0 <= last").select("session_id", F.lit(0).alias("j"), F.lit(0).cast("long").alias("list_id"), F.col("rank0").alias("r"), "connector_id", F.col("p0").alias("v"))
    was = F.coalesce(F.lag("v").over(Window.partitionBy("session_id", "j").orderBy("r")), F.lit(0.0))
    round_ = Window.partitionBy("session_id", "r").orderBy("j")
    read, unread = round_.rowsBetween(Window.unboundedPreceding, 0), round_.rowsBetween(1, Window.unboundedFollowing)
    cutoff = F.sum(F.col("v") * F.col("v")).over(read) + F.coalesce(F.sum(F.col("was") * F.col("was")).over(unread), F.lit(0.0))
    head = cells.unionByName(over).unionByName(zero).withColumn("was", was).withColumn("cutoff2", cutoff)
    head = settled(head.join(F.broadcast(shape), "session_id").select("*", turn.alias("turn")).drop("was", "last", "n_own_rows"), "head")

    # where each session halts
    seen = own.join(F.broadcast(shape.select("session_id", "n_own")), "session_id").groupBy("session_id", "connector_id").agg(F.min(F.least(turn, (F.col("rank0") - 1) * (F.col("n_own") + 1))).alias("seen"))
    found = scored.select("session_id", "connector_id", (F.col("distance") * F.col("distance")).alias("d")).join(seen, ["session_id", "connector_id"])
    found = settled(found, "found")
    both = found.select("session_id", "d", "seen", F.lit(None).cast("long").alias("turn")).unionByName(head.select("session_id", (F.col("cutoff2") - 1e-12).alias("d"), F.lit(None).cast("long").alias("seen"), "turn"))
    passed = F.min("turn").over(Window.partitionBy("session_id").orderBy(F.col("d").desc(), F.col("turn").isNotNull()).rowsBetween(Window.unboundedPreceding, 0))
    ready = both.withColumn("passed", passed).where("seen IS NOT NULL AND passed IS NOT NULL").select("session_id", F.greatest("seen", "passed").alias("ready"))
    nth = lambda df, c: df.withColumn("n", F.row_number().over(Window.partitionBy("session_id").orderBy(c))).where(F.col("n") == k).select("session_id", F.col(c))
    runs = settled(shape.join(nth(ready, "ready"), "session_id", "left").join(nth(found, "d"), "session_id", "left"), "runs")
    beyond = importance_list.select("rank0", "connector_id", "p0", (F.col("p0") * F.col("p0")).alias("square"))
    late = beyond.crossJoin(F.broadcast(runs.where("ready IS NULL AND d IS NOT NULL"))).where((F.col("rank0") > F.col("last")) & (F.col("square") + F.col("n_own") - 1e-12 > F.col("d")))
    runs = settled(runs.join(late.groupBy("session_id").agg(F.min("rank0").alias("halt")), "session_id", "left"), "runs")

    # accesses
    step = F.aggregate("lens", F.col("r"), lambda n, x: n + F.least(x, F.col("r") - 1)) + F.size(F.filter(F.slice("lens", F.lit(1), F.col("j")), lambda x: x >= F.col("r")))
    first = head.join(F.broadcast(runs.select("session_id", "ready")), "session_id").where((F.col("ready").isNull() | (F.col("turn") <= F.col("ready"))) & F.col("connector_id").isNotNull() & ((F.col("r") < total) | (F.col("j") == 0)))
    first = first.select("session_id", step.cast("long").alias("step"), "list_id", F.col("r").cast("long").alias("position"), "connector_id", F.col("v").alias("coordinate"), "cutoff2")
    rest = beyond.crossJoin(F.broadcast(runs.where("ready IS NULL").select("session_id", "n_own", "n_own_rows", "last", "halt"))).where((F.col("rank0") > F.col("last")) & (F.col("halt").isNull() | (F.col("rank0") <= F.col("halt"))))
    rest = rest.select("session_id", (F.col("n_own_rows") + F.col("rank0")).alias("step"), F.lit(0).cast("long").alias("list_id"), F.col("rank0").alias("position"), "connector_id", F.col("p0").alias("coordinate"), (F.col("square") + F.col("n_own")).alias("cutoff2"))
    return first.unionByName(rest)


def replay_sessions(selections: DataFrame, inlined: DataFrame, importance_list: DataFrame, scored: DataFrame, k: int = 3, limit0: int = 2_000, **options) -> DataFrame:
    """(session_id, step, list_id, position, connector_id, coordinate, cutoff2) of every access, session by session.

    Without options this is traces(). With them, a session's lists and a prefix of the importance list go to one task. The
    prefix starts with limit0 entries and doubles for the sessions that came to its end, until they halt or it is the whole list.
    """
    if not options:
        return traces(selections, inlined, importance_list, scored, k)
    columns = "session_id long, step long, list_id long, position long, connector_id long, coordinate double, cutoff2 double"
    pending = settled(selections, "selections")
    total, upto, out = importance_list.agg(F.max("rank0")).first()[0] or 0, limit0, None
    while True:
        own = scoring.candidates(pending, inlined).select("session_id", F.col("component_id").alias("list_id"), "rank", "connector_id", F.col("penalty").alias("w"))
        zero = importance_list.where(F.col("rank0") <= upto).crossJoin(F.broadcast(pending.select("session_id").distinct())).select("session_id", F.lit(0).cast("long").alias("list_id"), F.col("rank0").alias("rank"), "connector_id", F.col("p0").alias("w"))
        rows = own.select("session_id", (F.col("list_id") + 1).alias("list_id"), "rank", "connector_id", "w").unionByName(zero)
        rows = rows.join(scored.select("session_id", "connector_id", "distance"), ["session_id", "connector_id"], "left")

        whole = upto >= total

        def run(group: pd.DataFrame) -> pd.DataFrame:
            group = group.sort_values(["list_id", "rank"])
            every = {n: list(zip(x.connector_id, x.w, strict=True)) for n, x in group.groupby("list_id")}
            d = {g: x * x for g, x in zip(group.connector_id, group.distance, strict=True) if x == x}
            got = replay({n: x for n, x in every.items() if n}, every.get(0, []), d.get, sorted(n for n in every if n), k, **options)
            # at the end of a prefix, the session might have read on: one row without a step asks for more
            trace = got["trace"] if whole or got["depths"][0] < len(every.get(0, [])) else [(None,) * 6]
            out = pd.DataFrame(trace, columns=["step", "list_id", "position", "connector_id", "coordinate", "cutoff2"])
            out.insert(0, "session_id", group.session_id.iloc[0])
            return out

        traced = rows.groupBy("session_id").applyInPandas(run, columns)
        if not whole:
            traced = settled(traced, "traced")
        out = traced.where("step IS NOT NULL") if out is None else out.unionByName(traced.where("step IS NOT NULL"))
        if whole:
            return out
        pending = settled(pending.join(traced.where("step IS NULL"), "session_id", "left_semi"), "selections")
        if pending.isEmpty():
            return out
        upto *= 2
