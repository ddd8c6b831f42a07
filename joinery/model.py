"""The repository: components with interfaces, connectors with members, inheritance among both."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from joinery.functions.storage import settled

# Schemas of the repository's tables.
COMPONENTS = "component_id long, name string, category long, level int, parent_id long"
INTERFACE = "component_id long, direction string, relation string, attribute string"
CONNECTORS = "connector_id long, n_members int, rating double, ordinal long"
MEMBERS = "connector_id long, component_id long, position int"
CLOSURE = "special_id long, general_id long, hops int"


@dataclass
class Repository:
    components: DataFrame
    items: DataFrame
    connectors: DataFrame
    members: DataFrame


def graph(repo: Repository, parents: DataFrame, connector_parents: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Typed nodes and edges: members, inheritance of components, inheritance of connectors."""
    nodes = repo.components.select(F.lit("component").alias("kind"), F.col("component_id").alias("id")).unionByName(repo.connectors.select(F.lit("connector").alias("kind"), F.col("connector_id").alias("id")))
    edges = (
        repo.members.select(F.lit("member").alias("edge_kind"), F.col("connector_id").alias("src"), F.col("component_id").alias("dst"))
        .unionByName(parents.select(F.lit("component_isa").alias("edge_kind"), F.col("child_id").alias("src"), F.col("parent_id").alias("dst")))
        .unionByName(connector_parents.select(F.lit("connector_isa").alias("edge_kind"), F.col("child_id").alias("src"), F.col("parent_id").alias("dst")))
    )
    return nodes, edges


def flatten(members: DataFrame, nested: DataFrame) -> DataFrame:
    """Atomic members of connectors that import connectors: nested (connector_id, imported_id) is followed to its end.

    Reach doubles each round until a round finds nothing new, so a depth of d takes about log2(d) rounds, each written to the
    shared folder. A connector that imports itself by way of others has the members of all of them.
    """
    reach = settled(nested.select("connector_id", "imported_id").distinct(), "imports")
    n, before = reach.count(), 0
    while n > before:
        step = reach.alias("x").join(reach.alias("y"), F.col("x.imported_id") == F.col("y.connector_id")).select(F.col("x.connector_id"), F.col("y.imported_id"))
        reach = settled(reach.unionByName(step).distinct(), "imports")
        n, before = reach.count(), n
    own = members.select("connector_id", "component_id")
    via = reach.join(own.withColumnRenamed("connector_id", "imported_id"), "imported_id").select("connector_id", "component_id")
    return own.unionByName(via).distinct()


def check(repo: Repository, base: DataFrame | None = None, weights: tuple[float, float, float] = (1 / 3, 1 / 3, 1 / 3)) -> DataFrame:
    """(assumption, violations): members for each connector, interfaces for each component, known members, priors and weights that sum to 1."""
    ids = repo.components.select("component_id")
    parts = [
        repo.connectors.join(repo.members, "connector_id", "left_anti").select(F.lit("connector_without_member").alias("assumption")),
        ids.join(repo.items, "component_id", "left_anti").select(F.lit("component_without_interface").alias("assumption")),
        repo.members.join(ids, "component_id", "left_anti").select(F.lit("unknown_member").alias("assumption")),
    ]
    if base is not None:
        parts.append(base.groupBy("kind").agg(F.sum("base").alias("s")).where("abs(s - 1) > 1e-9").select(F.lit("prior_not_one").alias("assumption")))
    rows = parts[0]
    for p in parts[1:]:
        rows = rows.unionByName(p)
    names = ["connector_without_member", "component_without_interface", "unknown_member", "prior_not_one", "weights_not_one"]
    spark = repo.components.sparkSession
    listed = spark.createDataFrame([(n, int(n == "weights_not_one" and abs(sum(weights) - 1) > 1e-9)) for n in names], "assumption string, own long")
    return listed.join(rows.groupBy("assumption").count(), "assumption", "left").select("assumption", (F.coalesce("count", F.lit(0)) + F.col("own")).alias("violations"))
