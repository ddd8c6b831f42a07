"""Sorted lists, made offline: for each component the connectors that reach it, and all connectors by importance."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from joinery.functions.ranks import global_rank

DIGITS = 9  # coordinates are rounded to so many places, so that sums in another order rank alike
BLOCK = 16_384  # components and connectors on the two sides of a block of streamed lists


def stand_ins(members: DataFrame, closure: DataFrame, tie: str = "min_id", seed: int = 0) -> DataFrame:
    """(component_id, connector_id, penalty, stand_in): the closest member that may stand in for each component.

    A component that is a member stands for itself. Ties go to the smallest id, or to the smallest seeded hash.
    """
    if tie not in ("min_id", "seeded"):
        raise ValueError(tie)
    order = F.col("general_id") if tie == "min_id" else F.xxhash64(F.lit(seed), "general_id", "connector_id")
    met = members.select("connector_id", F.col("component_id").alias("general_id")).join(closure.select("special_id", "general_id", "penalty"), "general_id")
    best = F.min_by(F.struct("penalty", "general_id"), F.struct("penalty", F.col("special_id") != F.col("general_id"), order))
    return met.groupBy(F.col("special_id").alias("component_id"), "connector_id").agg(best.alias("b")).select("component_id", "connector_id", F.col("b.penalty").alias("penalty"), F.col("b.general_id").alias("stand_in"))


def stand_ins_streamed(members: DataFrame, closure: DataFrame, tie: str = "min_id", seed: int = 0) -> DataFrame:
    """The same rows, for lists far larger than what they are made of: no row of a list is dealt, sorted or written.

    A row of the closure carries the ancestors that come before its own, a member the other members of its connector, so
    each joined row says by itself whether a closer member stands in. Masks of both spare most rows the look at the arrays.
    A general component's heirs and connectors meet in blocks of BLOCK by BLOCK, so a hot one is shared by many tasks.
    """
    if tie not in ("min_id", "seeded"):
        raise ValueError(tie)
    spark = members.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    mask = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda m, x: m.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(F.xxhash64(x), F.lit(64)).cast("int"))))
    above = closure.groupBy("special_id").agg(F.collect_set(F.struct("penalty", (F.col("special_id") != F.col("general_id")).alias("other"), "general_id")).alias("above"))
    own = above.select("special_id", "above", F.explode("above").alias("g"))
    near = lambda x: F.struct(x["penalty"], x["other"])
    sooner = F.filter("above", lambda x: near(x) < near(F.col("g")))
    equal = F.filter("above", lambda x: (near(x) == near(F.col("g"))) & (x["general_id"] != F.col("g.general_id")))
    own = own.select("special_id", "g.general_id", "g.penalty", F.transform(sooner, lambda x: x["general_id"]).alias("sooner"), F.transform(equal, lambda x: x["general_id"]).alias("equal"))
    own = own.withColumn("rivals", mask(F.concat("sooner", "equal")))
    whole = members.groupBy("connector_id").agg(F.collect_set("component_id").alias("members"))
    order = (lambda g: g) if tie == "min_id" else (lambda g: F.struct(F.xxhash64(F.lit(seed), g, "connector_id"), g))
    met = whole.select("connector_id", "members", F.explode("members").alias("general_id")).withColumn("others", mask(F.array_remove("members", F.col("general_id"))))
    met = met.withColumn("first", F.filter("members", lambda g: order(g) < order(F.col("general_id"))))  # those that win a tie
    blocks = lambda df, name: df.groupBy("general_id").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias(name))
    shape = blocks(closure, "n_heirs").join(blocks(met, "n_uses"), "general_id")
    dealt = lambda df, key, by, over: df.join(shape, "general_id").withColumn(f"{by}_block", F.pmod(F.xxhash64(key), F.col(f"n_{by}")).cast("int")).withColumn(f"{over}_block", F.explode(F.sequence(F.lit(0), F.col(f"n_{over}") - 1))).drop("n_heirs", "n_uses").repartition(n, "general_id", "heirs_block", "uses_block")
    rows = dealt(own, "special_id", "heirs", "uses").join(dealt(met, "connector_id", "uses", "heirs"), ["general_id", "heirs_block", "uses_block"])
    closer = F.arrays_overlap("members", "sooner") | F.arrays_overlap("first", "equal")  # compiled, as no lambda is in it
    rows = rows.where((F.col("others").bitwiseAND(F.col("rivals")) == 0) | ~closer)
    return rows.select(F.col("special_id").alias("component_id"), "connector_id", "penalty", F.col("general_id").alias("stand_in"))


def penalty(members: DataFrame, closure: DataFrame, tie: str = "min_id", seed: int = 0) -> DataFrame:
    """Penalty lists: rank within a component by (penalty, connector), and the block of ranks that a prefix is read by."""
    return _ranked(stand_ins(members, closure, tie, seed))


def _ranked(rows: DataFrame) -> DataFrame:
    # a component that most connectors reach has its list dealt to many tasks
    return global_rank(rows, ["penalty", "connector_id"], keys=["component_id"]).withColumn("rank_block", block_of(F.col("rank")))


def block_of(rank: Column) -> Column:
    """0 for ranks below 64, then one more for every doubling."""
    return F.greatest(F.lit(0), F.floor(F.log2(rank)).cast("int") - 5).cast("int")


def importance(imp: DataFrame, axis: str = "minmax") -> DataFrame:
    """(connector_id, p0, rank0): inverted importance of real connectors, 0 for the most important."""
    g = imp.where("kind = 'connector'").select(F.col("id").alias("connector_id"), "imp")
    if axis == "one_minus":
        points = g.select("connector_id", F.round(1 - F.col("imp"), DIGITS).alias("p0"))
    elif axis == "minmax":
        ends = g.agg(F.max("imp").alias("_max"), F.min("imp").alias("_min"))  # one row
        p0 = F.when(F.round(F.col("_max") - F.col("_min"), 15) > 0, (F.col("_max") - F.col("imp")) / (F.col("_max") - F.col("_min"))).otherwise(0.0)
        points = g.crossJoin(F.broadcast(ends)).select("connector_id", F.round(p0, DIGITS).alias("p0"))
    else:
        raise ValueError(axis)
    return global_rank(points, ["p0", "connector_id"], "rank0")


def inline(lists: DataFrame, members: DataFrame, importance_list: DataFrame) -> DataFrame:
    """Lists with the connector's members and importance in each row, so that scoring needs no look-up."""
    whole = members.groupBy("connector_id").agg(F.sort_array(F.collect_set("component_id")).alias("members")).join(importance_list, "connector_id")
    return lists.join(whole, "connector_id")


def definitions(members: DataFrame, importance_list: DataFrame) -> DataFrame:
    """(connector_id, members, p0, rank0): the separate index of definitions."""
    return members.groupBy("connector_id").agg(F.sort_array(F.collect_set("component_id")).alias("members")).join(importance_list, "connector_id")


def write(inlined: DataFrame, path: str, files: int | None = None) -> DataFrame:
    """Parquet by rank block, sorted by component and rank, so that a prefix of a component's list is a few row groups; read again."""
    spark = inlined.sparkSession
    n = files or int(spark.conf.get("spark.sql.shuffle.partitions"))
    inlined.repartitionByRange(n, "rank_block", "component_id").sortWithinPartitions("rank_block", "component_id", "rank").write.partitionBy("rank_block").mode("overwrite").parquet(path)
    return spark.read.schema(inlined.schema).parquet(path)


def among(column: str, ids: list[int]) -> Column:
    """Whether a column is one of the ids, as one expression however many there are."""
    return F.expr(f"{column} IN ({', '.join(f'{int(x)}L' for x in ids)})" if ids else "false")


def prefix(lists: DataFrame, ids: DataFrame | list[int] | None, upto_rank: int) -> DataFrame:
    """Rows with a rank of at most upto_rank, of the given components' lists: (component_id), or their ids where they are few.

    Blocks beyond the prefix are not listed, and the conditions, ids that are named among them, reach the scan's row groups.
    """
    rows = lists.where((F.col("rank_block") <= max(0, upto_rank.bit_length() - 6)) & (F.col("rank") <= upto_rank))
    if ids is None:
        return rows
    if isinstance(ids, list):
        return rows.where(among("component_id", ids))
    return rows.join(ids.select("component_id").distinct(), "component_id", "left_semi")


def lengths(lists: DataFrame) -> DataFrame:
    return lists.groupBy("component_id").agg(F.count("*").alias("length"))


def append(old: DataFrame, members: DataFrame, closure: DataFrame) -> DataFrame:
    """Penalty lists with new connectors' members added; only components that they reach are ranked anew."""
    fresh = stand_ins(members, closure)
    touched = fresh.select("component_id").distinct()
    rows = old.select("component_id", "connector_id", "penalty", "stand_in")
    again = rows.join(touched, "component_id", "left_semi").unionByName(fresh)
    return old.select("component_id", "connector_id", "penalty", "stand_in", "rank", "rank_block").join(touched, "component_id", "left_anti").unionByName(_ranked(again))
