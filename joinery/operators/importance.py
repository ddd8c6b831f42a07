"""Importance of components and connectors: a joint fixpoint of use, inheritance and a prior.

Every connector hands its mass in equal parts to its members, every component to the connectors that use it, and every
node to itself and its direct specialisations; a prior is mixed in. An artificial connector that links all components
is kept as one number, not as edges.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from joinery.functions.storage import settled
from joinery.model import Repository


def nodes(repo: Repository) -> DataFrame:
    return repo.components.select(F.lit("component").alias("kind"), F.col("component_id").alias("id")).unionByName(repo.connectors.select(F.lit("connector").alias("kind"), F.col("connector_id").alias("id")))


def normalised(df: DataFrame, value: str = "base") -> DataFrame:
    """(kind, id, base) with each kind's values summing to 1; a kind without mass gets equal shares."""
    total = df.groupBy("kind").agg(F.sum(value).alias("_t"), F.count("*").alias("_n"))  # a row a kind
    return df.join(F.broadcast(total), "kind").select("kind", "id", F.when(F.col("_t") > 0, F.col(value) / F.col("_t")).otherwise(1 / F.col("_n")).alias("base"))


def base_uniform(repo: Repository) -> DataFrame:
    return normalised(nodes(repo).withColumn("base", F.lit(1.0)))


def base_zipf(repo: Repository, s: float = 1.0) -> DataFrame:
    """Shares that fall with the power s of the rank by id; ids of components are ranks already, connectors have ordinals."""
    c = repo.components.select(F.lit("component").alias("kind"), F.col("component_id").alias("id"), F.col("component_id").alias("r"))
    g = repo.connectors.select(F.lit("connector").alias("kind"), F.col("connector_id").alias("id"), F.col("ordinal").alias("r"))
    return normalised(c.unionByName(g).select("kind", "id", F.pow(F.col("r") + 1, F.lit(-float(s))).alias("base")))


def base_usage(repo: Repository, usage: DataFrame) -> DataFrame:
    """usage: (component_id, amount). A connector's use is the mean of its members'."""
    used = repo.components.join(usage.groupBy("component_id").agg(F.sum("amount").alias("amount")), "component_id", "left").select("component_id", F.coalesce("amount", F.lit(0.0)).alias("base"))
    g = repo.members.join(used, "component_id").groupBy("connector_id").agg(F.avg("base").alias("base"))
    return normalised(used.select(F.lit("component").alias("kind"), F.col("component_id").alias("id"), "base").unionByName(g.select(F.lit("connector").alias("kind"), F.col("connector_id").alias("id"), "base")))


def base_rating(repo: Repository) -> DataFrame:
    """Connectors by rating; a component by the mean rating of the connectors that use it."""
    g = repo.connectors.select("connector_id", F.coalesce("rating", F.lit(0.0)).alias("base"))
    own = repo.members.join(g, "connector_id").groupBy("component_id").agg(F.avg("base").alias("base"))
    c = repo.components.select("component_id").join(own, "component_id", "left").select(F.lit("component").alias("kind"), F.col("component_id").alias("id"), F.coalesce("base", F.lit(0.0)).alias("base"))
    return normalised(c.unionByName(g.select(F.lit("connector").alias("kind"), F.col("connector_id").alias("id"), "base")))


def base_given(ranks: DataFrame) -> DataFrame:
    """(kind, id, value) of any source, normalised."""
    return normalised(ranks, "value")


def edges(repo: Repository, parents: DataFrame, connector_parents: DataFrame | None = None, universal: str = "flow") -> DataFrame:
    """(kind, id, to_kind, to_id, use, share): what part of a node's mass goes where, by use or by inheritance.

    Components also give to the artificial connector (kind 'universal', id -1), which counts among their users unless
    there is none; sums by target are made where the edges lie, so it is no hub. What it gives back is one number.
    """
    sizes = repo.members.groupBy("connector_id").agg(F.count("*").alias("n_members"))
    extra = 0 if universal == "none" else 1
    users = repo.components.select("component_id").join(repo.members.groupBy("component_id").agg(F.count("*").alias("n")), "component_id", "left").select("component_id", (F.coalesce("n", F.lit(0)) + extra).alias("n_users"))
    name = lambda kind, column: (F.lit(kind), F.col(column))

    def link(df: DataFrame, source, target, use: bool, share) -> DataFrame:
        return df.select(source[0].alias("kind"), source[1].alias("id"), target[0].alias("to_kind"), target[1].alias("to_id"), F.lit(use).alias("use"), share.alias("share"))

    component, connector = name("component", "component_id"), name("connector", "connector_id")
    artificial = (F.lit("universal"), F.lit(-1).cast("long"))
    down = link(repo.members.join(sizes, "connector_id"), connector, component, True, 1 / F.col("n_members"))
    up = link(repo.members.join(users, "component_id"), component, connector, True, 1 / F.col("n_users"))
    isa = parents.select(F.lit("component").alias("kind"), F.col("parent_id").alias("source"), F.col("child_id").alias("target"))
    if connector_parents is not None:
        isa = isa.unionByName(connector_parents.select(F.lit("connector").alias("kind"), F.col("parent_id").alias("source"), F.col("child_id").alias("target")))
    isa = isa.unionByName(nodes(repo).select("kind", F.col("id").alias("source"), F.col("id").alias("target")))
    split = isa.withColumn("share", F.lit(1.0) / F.count("*").over(Window.partitionBy("kind", "source")))
    out = down.unionByName(up).unionByName(link(split, (F.col("kind"), F.col("source")), (F.col("kind"), F.col("target")), False, F.col("share")))
    if universal == "flow":
        out = out.unionByName(link(users, component, artificial, True, 1 / F.col("n_users")))
        out = out.unionByName(link(repo.components.sparkSession.range(1), artificial, artificial, False, F.lit(1.0)))
    return out


def step(links: DataFrame, prior: DataFrame, imp: DataFrame, weights: tuple[float, float, float], given: float) -> DataFrame:
    """One simultaneous round over both kinds; given: what the artificial connector hands each component."""
    alpha, beta, gamma = weights
    sent = links.join(imp, ["kind", "id"]).select(F.col("to_kind").alias("kind"), F.col("to_id").alias("id"), (F.col("imp") * F.col("share") * F.when(F.col("use"), F.lit(alpha)).otherwise(F.lit(beta))).alias("m"))
    own = prior.select("kind", "id", (gamma * F.col("base") + F.when(F.col("kind") == "component", F.lit(given)).otherwise(F.lit(0.0))).alias("m"))
    return sent.unionByName(own).groupBy("kind", "id").agg(F.sum("m").alias("imp"))


def rounds(repo: Repository, parents: DataFrame, base: DataFrame, weights=(1 / 3, 1 / 3, 1 / 3), iterations: int = 10, universal: str = "flow", connector_parents: DataFrame | None = None):
    """Yields (i, importance) for i = 0..iterations; each round is written to the shared folder and is read twice."""
    if universal not in ("flow", "none", "pinned_zero"):
        raise ValueError(universal)
    links, base = settled(edges(repo, parents, connector_parents, universal), "edges"), settled(base, "base")
    n, u = repo.components.count(), 0.0
    imp = base.select("kind", "id", F.col("base").alias("imp"))
    if universal == "flow":
        imp = imp.unionByName(imp.sparkSession.createDataFrame([("universal", -1, 0.0)], "kind string, id long, imp double"))
    yield 0, imp
    for i in range(1, iterations + 1):
        imp = settled(step(links, base, imp, weights, weights[0] * u / n), "importance")
        if universal == "flow":
            u = imp.where("kind = 'universal'").first()["imp"]
        yield i, imp


def residual(a: DataFrame, b: DataFrame) -> DataFrame:
    """The sum of changes between two rounds."""
    return a.join(b.withColumnRenamed("imp", "was"), ["kind", "id"]).agg(F.sum(F.abs(F.col("imp") - F.col("was"))).alias("l1"))


def fixpoint(repo: Repository, parents: DataFrame, base: DataFrame, weights=(1 / 3, 1 / 3, 1 / 3), iterations: int | None = None, max_iter: int = 50, tol: float = 1e-9, universal: str = "flow", connector_parents: DataFrame | None = None, every: int = 5) -> DataFrame:
    """Importance after a fixed number of rounds, or once a round changes less than tol in all, which is tried every few.

    With a prior weight of gamma > 0 the change falls by 1 - gamma a round at least, so max_iter is reached only
    without a prior, where use alone may swing between the two kinds.
    """
    last = None
    for i, imp in rounds(repo, parents, base, weights, iterations or max_iter, universal, connector_parents):
        if iterations is None and i and i % every == 0 and residual(imp, last).first()["l1"] < tol:
            break
        last = imp
    return imp


def trace(repo: Repository, parents: DataFrame, base: DataFrame, weights=(1 / 3, 1 / 3, 1 / 3), iterations: int = 10, universal: str = "flow", connector_parents: DataFrame | None = None) -> DataFrame:
    """(iteration, component_mass, connector_mass, l1): masses with the artificial connector's, changes since the round before."""
    out, last = None, None
    for i, imp in rounds(repo, parents, base, weights, iterations, universal, connector_parents):
        mass = imp.agg(F.sum(F.when(F.col("kind") == "component", F.col("imp")).otherwise(0.0)).alias("component_mass"), F.sum(F.when(F.col("kind") != "component", F.col("imp")).otherwise(0.0)).alias("connector_mass"))
        change = residual(imp, last) if last is not None else imp.sparkSession.range(1).select(F.lit(None).cast("double").alias("l1"))
        row = mass.crossJoin(change).select(F.lit(i).alias("iteration"), "component_mass", "connector_mass", "l1")
        out, last = row if out is None else out.unionByName(row), imp
    return out


def grid(repo: Repository, parents: DataFrame, base: DataFrame, settings: list[tuple[float, float, float]], iterations: int = 10, **options) -> DataFrame:
    """(setting_id, kind, id, imp) for each (alpha, beta, gamma)."""
    out = None
    for k, weights in enumerate(settings):
        one = fixpoint(repo, parents, base, weights, iterations, **options).select(F.lit(k).alias("setting_id"), "kind", "id", "imp")
        out = one if out is None else out.unionByName(one)
    return out


def connectivity(repo: Repository, parents: DataFrame, beta: float = 1 / 3, max_rounds: int = 50) -> DataFrame:
    """(n_parts, largest, self_loops): parts of the graph of members and inheritance, by spreading least labels."""
    m = repo.members.select(F.concat(F.lit("c"), "component_id").alias("a"), F.concat(F.lit("g"), "connector_id").alias("b"))
    p = parents.select(F.concat(F.lit("c"), "child_id").alias("a"), F.concat(F.lit("c"), "parent_id").alias("b"))
    edges = m.unionByName(p)
    edges = settled(edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))), "edges")
    labels = settled(nodes(repo).select(F.concat(F.when(F.col("kind") == "component", "c").otherwise("g"), "id").alias("a")).withColumn("l", F.col("a")), "labels")
    for _ in range(max_rounds):
        near = edges.join(labels.select(F.col("a").alias("b"), F.col("l").alias("nl")), "b").groupBy("a").agg(F.min("nl").alias("nl"))
        fresh = labels.join(near, "a", "left").select("a", "l", F.least("l", F.coalesce("nl", "l")).alias("n"))
        # a label's own label is at least as small
        jump = settled(fresh.join(fresh.select(F.col("a").alias("n"), F.col("n").alias("j")), "n").select("a", "l", F.least("n", "j").alias("n")), "labels")
        labels = jump.select("a", F.col("n").alias("l"))
        if jump.where("l <> n").isEmpty():
            break
    sizes = labels.groupBy("l").count()
    return sizes.agg(F.count("*").alias("n_parts"), F.max("count").alias("largest")).withColumn("self_loops", F.lit(beta > 0))


def top(imp: DataFrame, kind: str, k: int) -> DataFrame:
    return imp.where(F.col("kind") == kind).orderBy(F.round("imp", 12).desc(), "id").limit(k)
