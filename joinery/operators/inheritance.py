"""Inheritance of components and connectors, and generalisation penalties."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from joinery.functions.storage import settled


def extract(components: DataFrame, interface: str = "interface") -> DataFrame:
    """interface_items from components with interface array<struct<direction, relation, attribute>>; empty interfaces raise.

    A relation without attributes is a row with a null attribute; repeated entries count once.
    """
    whole = components.select("component_id", F.when(F.size(interface) > 0, F.array_distinct(interface)).otherwise(F.raise_error("empty interface")).alias("i"))
    return whole.select("component_id", F.explode("i").alias("x")).select("component_id", "x.direction", "x.relation", "x.attribute")


def item_key() -> Column:
    return F.concat_ws("\x1f", "direction", "relation", F.coalesce("attribute", F.lit("")))


def syntactic(items: DataFrame, include_self: bool = True, shared: bool = False, special: DataFrame | None = None) -> DataFrame:
    """(special_id, general_id): every item of the general component is one of the special component's.

    A general component is looked for by its rarest item only, so hot items never join with themselves; the whole of
    its items is then checked against the special component's in the joined row. shared: even the rarest item may be
    one of many components, so special components bring their items along and no pair that fails is dealt again.
    special: (component_id) of those whose general components are asked for, all by default.
    """
    keyed = items.select("component_id", item_key().alias("item")).distinct()
    df = keyed.groupBy("item").agg(F.count("*").alias("df"))
    ranked = keyed.join(df, "item")
    general = ranked.groupBy("component_id").agg(F.min_by("item", F.struct("df", "item")).alias("probe"), F.collect_set("item").alias("wanted"))
    if special is not None:
        keyed = keyed.join(special.select("component_id").distinct(), "component_id", "left_semi")
    special = keyed.groupBy("component_id").agg(F.collect_set("item").alias("have"))
    if shared:
        each = special.select(F.col("component_id").alias("special_id"), "have", F.explode("have").alias("item"))
        pairs = each.join(general.withColumnRenamed("component_id", "general_id"), F.col("item") == F.col("probe")).where(F.size(F.array_except("wanted", "have")) == 0).select("special_id", "general_id")
        return pairs if include_self else pairs.where("special_id <> general_id")
    reach = keyed.withColumnRenamed("component_id", "special_id").join(general.withColumnRenamed("component_id", "general_id"), F.col("item") == F.col("probe")).select("special_id", "general_id", "wanted")
    pairs = reach.join(special.withColumnRenamed("component_id", "special_id"), "special_id").where(F.size(F.array_except("wanted", "have")) == 0).select("special_id", "general_id")
    return pairs if include_self else pairs.where("special_id <> general_id")


def from_parents(parents: DataFrame, nodes: DataFrame) -> DataFrame:
    """(special_id, general_id, hops) of all ancestors and of each node itself, by doubling the reach of paths.

    Ends with the round that finds no new pair, so a depth of d takes about log2(d) rounds, each written to the shared folder. Edges
    that lead back to where they start raise a ValueError.
    """
    closure = settled(parents.select(F.col("child_id").alias("special_id"), F.col("parent_id").alias("general_id"), F.lit(1).alias("hops")).distinct(), "ancestors")
    n = closure.count()
    while n:
        if not closure.where("special_id = general_id").isEmpty():
            raise ValueError("a component inherits from itself by way of others")
        step = closure.alias("x").join(closure.alias("y"), F.col("x.general_id") == F.col("y.special_id")).select(F.col("x.special_id"), F.col("y.general_id"), (F.col("x.hops") + F.col("y.hops")).alias("hops"))
        closure = settled(closure.unionByName(step).groupBy("special_id", "general_id").agg(F.min("hops").alias("hops")), "ancestors")
        n, before = closure.count(), n
        if n == before:
            break
    return closure.unionByName(nodes.select(F.col("component_id").alias("special_id"), F.col("component_id").alias("general_id"), F.lit(0).alias("hops")))


def recursive(parents: DataFrame, nodes: DataFrame) -> DataFrame:
    """The same closure by a recursive query, however many rows it has; only edges that lead in a circle exceed its levels."""
    spark = parents.sparkSession
    parents.createOrReplaceTempView("_parents")
    nodes.createOrReplaceTempView("_nodes")
    levels = parents.count() + 1
    return spark.sql(f"""
        WITH RECURSIVE up(special_id, general_id, hops) MAX RECURSION LEVEL {levels} AS (
          SELECT component_id, component_id, 0 FROM _nodes
          UNION ALL
          SELECT up.special_id, p.parent_id, up.hops + 1 FROM up JOIN _parents p ON up.general_id = p.child_id)
        SELECT special_id, general_id, hops FROM up LIMIT ALL""")


def direct(closure: DataFrame, special: str = "special_id", general: str = "general_id") -> DataFrame:
    """(child_id, parent_id): pairs with no third class between them, over classes of mutual inheritance named by their least id."""
    pairs = closure.select(F.col(special).alias("s"), F.col(general).alias("g")).where("s <> g").distinct()
    mutual = pairs.alias("x").join(pairs.alias("y"), (F.col("x.s") == F.col("y.g")) & (F.col("x.g") == F.col("y.s"))).select(F.col("x.s").alias("s"), F.col("x.g").alias("g"))
    other = mutual.where("g < s").select(F.col("s").alias("dropped")).distinct()
    strict = pairs.join(mutual, ["s", "g"], "left_anti").join(other, F.col("s") == F.col("dropped"), "left_anti").join(other, F.col("g") == F.col("dropped"), "left_anti")
    two = strict.alias("x").join(strict.alias("y"), F.col("x.g") == F.col("y.s")).select(F.col("x.s").alias("s"), F.col("y.g").alias("g")).distinct()
    return strict.join(two, ["s", "g"], "left_anti").select(F.col("s").alias("child_id"), F.col("g").alias("parent_id"))


def external(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Closure of inheritance edges from outside (child_id, parent_id), whatever relation they stand for."""
    return from_parents(edges, nodes)


def interface_gap(closure: DataFrame, items: DataFrame) -> DataFrame:
    """closure with penalty: the share of the special component's attributes that the general one lacks."""
    sizes = items.where("attribute IS NOT NULL").groupBy("component_id").agg(F.countDistinct("direction", "relation", "attribute").alias("size"))
    out = closure.join(sizes.select(F.col("component_id").alias("special_id"), F.col("size").alias("_s")), "special_id").join(sizes.select(F.col("component_id").alias("general_id"), F.col("size").alias("_g")), "general_id")
    return out.withColumn("penalty", 1 - F.col("_g") / F.col("_s")).drop("_s", "_g")


def given(edges: DataFrame) -> DataFrame:
    """Edges with a penalty of the user's own, which must lie in [0, 1)."""
    ok = (F.col("penalty") >= 0) & (F.col("penalty") < 1)
    return edges.withColumn("penalty", F.when(ok, F.col("penalty")).otherwise(F.raise_error("penalty outside [0, 1)")))


def connectors(members: DataFrame, closure: DataFrame, injective: bool = False, include_self: bool = True) -> DataFrame:
    """(special_id, general_id) of connectors: each member of the general one has an heir among the special one's members.

    A general connector is looked for by the one of its members that the fewest connectors reach, so a member that most
    connectors share meets nobody; all its members are then checked against what the special connector reaches, in the joined
    row. With injective=True the heirs must differ, which a matching per pair decides.
    """
    m = members.select("connector_id", "component_id").distinct()
    up = closure.select("special_id", "general_id")
    reach = m.join(up, m["component_id"] == up["special_id"]).select(F.col("connector_id").alias("s"), "general_id").distinct()
    df = reach.groupBy("general_id").agg(F.count("*").alias("df"))
    general = m.join(df, m["component_id"] == df["general_id"], "left").groupBy(F.col("connector_id").alias("g")).agg(F.min_by("component_id", F.struct(F.coalesce("df", F.lit(0)), "component_id")).alias("probe"), F.collect_set("component_id").alias("wanted"))
    have = reach.groupBy("s").agg(F.collect_set("general_id").alias("have"))
    met = reach.join(general, reach["general_id"] == general["probe"]).select("s", "g", "wanted")
    if not include_self:
        met = met.where("s <> g")
    pairs = met.join(have, "s").where(F.size(F.array_except("wanted", "have")) == 0).select(F.col("s").alias("special_id"), F.col("g").alias("general_id"))
    if not injective:
        return pairs

    def match(group: pd.DataFrame) -> pd.DataFrame:
        options = group.groupby("component_id")["heir"].apply(list).to_dict()
        taken: dict = {}

        def place(m: int, seen: set) -> bool:
            for h in options[m]:
                if h not in seen:
                    seen.add(h)
                    if h not in taken or place(taken[h], seen):
                        taken[h] = m
                        return True
            return False

        good = all(place(m, set()) for m in options)
        return group[["s", "g"]].head(1).rename(columns={"s": "special_id", "g": "general_id"}) if good else pd.DataFrame({"special_id": pd.Series(dtype="int64"), "general_id": pd.Series(dtype="int64")})

    wanted = pairs.select(F.col("special_id").alias("s"), F.col("general_id").alias("g")).join(m.select(F.col("connector_id").alias("g"), "component_id"), "g")
    heirs = m.select(F.col("connector_id").alias("s"), F.col("component_id").alias("heir")).join(up, F.col("heir") == up["special_id"]).select("s", "heir", F.col("general_id").alias("component_id"))
    kept = wanted.join(heirs, ["s", "component_id"]).select("s", "g", "component_id", "heir").distinct()
    return kept.groupBy("s", "g").applyInPandas(match, "special_id long, general_id long")


def substitutable(members: DataFrame, closure: DataFrame) -> DataFrame:
    """(connector_id, old_id, new_id): new_id inherits from a member and may replace it."""
    pairs = closure.where("special_id <> general_id").select(F.col("general_id").alias("old_id"), F.col("special_id").alias("new_id"))
    return members.select("connector_id", F.col("component_id").alias("old_id")).join(pairs, "old_id").select("connector_id", "old_id", "new_id")


def ties(closure: DataFrame) -> DataFrame:
    """(special_id, n_tied): how many parents share the least positive penalty, where there are several."""
    best = Window.partitionBy("special_id")
    near = closure.where("special_id <> general_id").withColumn("least", F.min("penalty").over(best)).where("penalty = least")
    return near.groupBy("special_id").agg(F.count("*").alias("n_tied")).where("n_tied > 1")
