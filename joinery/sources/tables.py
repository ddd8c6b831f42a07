"""Repositories made from the given tables, and from none."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from joinery.functions.ranks import global_rank
from joinery.model import Repository

SET = 20  # components of a category


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def parent_of(key: str = "component_id", depth: int = 5) -> str:
    """SQL of the parent in a category of SET components with levels up to a bound that follows from the category."""
    c, i = f"({key} div {SET})", f"({key} % {SET})"
    bound = f"(1 + (7 * {c} + 3) % {depth})"
    return f"CASE WHEN {i} = 0 OR {bound} = 1 THEN NULL WHEN {i} < {bound} THEN {key} - 1 ELSE {SET} * {c} + (5 * {i} + 3 * {c}) % ({bound} - 1) END"


def with_levels(nodes: DataFrame, depth: int) -> DataFrame:
    """component_id, parent_id, level: by as many narrow steps as there are levels, all within a row."""
    out = nodes.withColumn("parent_id", F.expr(parent_of("component_id", depth)).cast("long")).withColumn("_up", F.col("parent_id")).withColumn("level", F.lit(1))
    for _ in range(depth):
        out = out.withColumn("level", F.col("level") + F.col("_up").isNotNull().cast("int")).withColumn("_up", F.expr(parent_of("_up", depth)).cast("long"))
    return out.drop("_up")


def own_items(nodes: DataFrame) -> DataFrame:
    """Attributes that a component owns: roots 2 + size % 4, others 1 + size % 4; every fourth in a relation of its own."""
    n = F.expr("CASE WHEN parent_id IS NULL THEN 2 ELSE 1 END + p_size % 4")
    rows = nodes.select("component_id", F.explode(F.sequence(F.lit(0), n - 1)).alias("j"))
    own = F.concat(F.lit("x"), F.col("component_id").cast("string"))
    relation = F.when(F.col("j") % 4 == 3, own).when(F.col("j") % 2 == 0, F.lit("rin")).otherwise(F.lit("rout"))
    return rows.select("component_id", F.when(F.col("j") % 2 == 0, "in").otherwise("out").alias("direction"), relation.alias("relation"), F.concat(F.lit("a"), F.col("component_id").cast("string"), F.lit("_"), F.col("j").cast("string")).alias("attribute"))


def inherited_items(components: DataFrame, own: DataFrame, depth: int) -> DataFrame:
    """Own attributes and those of all ancestors, the ancestors being listed in the row."""
    chain = components.select("component_id", F.col("component_id").alias("a0"))
    for k in range(depth):
        chain = chain.withColumn(f"a{k + 1}", F.expr(parent_of(f"a{k}", depth)).cast("long"))
    pairs = chain.select("component_id", F.explode(F.array(*(f"a{k}" for k in range(depth + 1)))).alias("from_id")).where("from_id IS NOT NULL")
    return pairs.join(own.withColumnRenamed("component_id", "from_id"), "from_id").select("component_id", "direction", "relation", "attribute")


def baskets(lines: DataFrame, n_components: int, complexity: int, width: int, ratio: float = 3.5) -> tuple[DataFrame, DataFrame]:
    """(connectors, members) of merged orders: the first 2 + g % (complexity - 1) distinct parts in a mixed order.

    Connectors with fewer parts are left out, and of the rest the first ratio * n_components by id are kept.
    """
    parts = lines.select(F.expr(f"l_orderkey div {width}").alias("connector_id"), F.col("l_partkey").alias("component_id")).where(F.col("component_id") < n_components).distinct()
    order = Window.partitionBy("connector_id").orderBy((31 * F.col("component_id") + 17 * F.col("connector_id")) % 1009, "component_id")
    wanted = 2 + (F.col("connector_id") % (complexity - 1) if complexity > 2 else F.lit(0))
    ranked = parts.withColumn("position", F.row_number().over(order)).withColumn("n_members", wanted.cast("int"))
    members = ranked.where("position <= n_members")
    whole = members.groupBy("connector_id", "n_members").agg(F.max("position").alias("have")).where("have = n_members")
    listed = global_rank(whole.select("connector_id", "n_members"), ["connector_id"], "ordinal").withColumn("ordinal", F.col("ordinal") - 1)
    listed = listed.where(F.col("ordinal") < int(ratio * n_components))
    return listed, members.join(listed.select("connector_id"), "connector_id").select("connector_id", "component_id", F.col("position").cast("int"))


def parts(spark: SparkSession, sf_dir: str, n: int, depth: int = 5) -> DataFrame:
    """The first n parts as components in categories of twenty, with parents and sizes."""
    part = table(spark, sf_dir, "part").where(F.col("p_partkey") < n)
    return with_levels(part.select(F.col("p_partkey").alias("component_id"), F.col("p_name").alias("name"), F.expr(f"p_partkey div {SET}").alias("category"), "p_size"), depth)


def map_a(spark: SparkSession, sf_dir: str, depth: int = 5, complexity: int = 5, width: int = 1, n_components: int | None = None) -> Repository:
    """Parts as components, merged orders as connectors."""
    n = n_components or table(spark, sf_dir, "part").count()
    nodes = parts(spark, sf_dir, n, depth)
    own = own_items(nodes)
    items = inherited_items(nodes, own, depth)
    connectors, members = baskets(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), n, complexity, width)
    rating = table(spark, sf_dir, "orders").groupBy(F.expr(f"o_orderkey div {width}").alias("connector_id")).agg(F.sum("o_totalprice").alias("rating"))
    connectors = connectors.join(rating, "connector_id", "left").select("connector_id", "n_members", "rating", "ordinal")
    return Repository(nodes.select("component_id", "name", "category", "level", "parent_id"), items, connectors, members)


def map_b(spark: SparkSession, sf_dir: str, coarse: bool = False) -> Repository:
    """A lattice of part facets: type, brand, both, both with size, and the part; orders as connectors on all levels.

    The coarse one ends at type and brand together, so its few components have very long lists.
    """
    part = table(spark, sf_dir, "part").select("p_partkey", "p_type", "p_brand", "p_size")
    pins = {"type": ["p_type"], "brand": ["p_brand"], "pair": ["p_type", "p_brand"], "triple": ["p_type", "p_brand", "p_size"], "part": ["p_type", "p_brand", "p_size", "p_partkey"]}
    if coarse:
        pins = {k: v for k, v in pins.items() if len(v) < 3}
    code = lambda kind: F.concat_ws("|", F.lit(kind), *(F.col(c).cast("string") for c in pins[kind]))
    nodes = None
    for kind, columns in pins.items():
        one = part.select(code(kind).alias("name"), F.array(*(F.concat(F.lit(f"{c}="), F.col(c).cast("string")) for c in columns)).alias("pinned")).distinct()
        nodes = one if nodes is None else nodes.unionByName(one)
    nodes = global_rank(nodes, ["name"], "component_id")
    items = nodes.select("component_id", F.lit("in").alias("direction"), F.lit("facet").alias("relation"), F.explode("pinned").alias("attribute"))
    # a part's components on all levels are found before its lines, which then carry numbers only
    levels = {2: "pair", 3: "brand", 4: "type"} if coarse else {0: "part", 1: "triple", 2: "pair", 3: "brand", 4: "type"}
    named = part.select("p_partkey", F.explode(F.array(*(F.struct(F.lit(at).alias("at"), code(kind).alias("name")) for at, kind in levels.items()))).alias("x")).select(F.col("p_partkey").alias("l_partkey"), "x.at", "x.name")
    known = named.join(nodes.select("name", "component_id"), "name").select("l_partkey", "at", "component_id")
    at = F.col("l_linenumber") % 3 + 2 if coarse else F.col("l_linenumber") % 5
    line = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("connector_id"), "l_partkey", at.cast("int").alias("at"))
    used = line.join(known, ["l_partkey", "at"]).select("connector_id", "component_id").repartition("connector_id").distinct()
    members = used.withColumn("position", F.row_number().over(Window.partitionBy("connector_id").orderBy("component_id")))
    sizes = members.groupBy("connector_id").agg(F.count("*").cast("int").alias("n_members"))
    sizes = global_rank(sizes, ["connector_id"], "ordinal").withColumn("ordinal", F.col("ordinal") - 1)
    components = nodes.select("component_id", "name", F.lit(0).cast("long").alias("category"), F.size("pinned").alias("level"), F.lit(None).cast("long").alias("parent_id"))
    return Repository(components, items, sizes.withColumn("rating", F.lit(1.0)), members)


def directories(spark: SparkSession, sf_dir: str, connectors: DataFrame) -> DataFrame:
    """(connector_id, directory): the region of the ordering customer."""
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")  # 25 rows in every size
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    owned = orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).select(F.col("o_orderkey").alias("connector_id"), F.col("n_regionkey").alias("directory"))
    return connectors.select("connector_id").join(owned, "connector_id")


def map_d(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(components, items) of pages: URL parameters are inputs, names of heading and link tags outputs."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    host = F.lower(F.regexp_extract("url", "://([^/?#]*)", 1))
    components = pages.select(F.col("page_id").alias("component_id"), F.col("url").alias("name"), host.alias("category"))
    inputs = pages.select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("url", F.lit("[?&]([^=&#]+)="), F.lit(1)))).alias("attribute")).select(F.col("page_id").alias("component_id"), F.lit("in").alias("direction"), F.lit("query").alias("relation"), "attribute")
    outputs = pages.select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit("<(h[1-6]|a|nav|article)[ >]"), F.lit(1)))).alias("attribute")).select(F.col("page_id").alias("component_id"), F.lit("out").alias("direction"), F.lit("tags").alias("relation"), "attribute")
    return components, inputs.unionByName(outputs)


def generated(spark: SparkSession, n_components: int = 10_000, ratio: float = 3.5, complexity: int = 5, depth: int = 5, seed: int = 1) -> Repository:
    """A repository of any size from no table: members mixed by linear congruences."""
    nodes = with_levels(spark.range(n_components).select(F.col("id").alias("component_id")), depth)
    nodes = nodes.withColumn("p_size", ((F.col("component_id") * 7919 + seed) % 50).cast("int"))
    items = inherited_items(nodes, own_items(nodes), depth)
    n = int(ratio * n_components)
    size = 2 + (F.col("connector_id") * 31 + seed) % (complexity - 1) if complexity > 2 else F.lit(2)
    rows = spark.range(n).select(F.col("id").alias("connector_id")).withColumn("size", size.cast("int"))
    drawn = rows.select("connector_id", F.posexplode(F.transform(F.sequence(F.lit(1), "size"), lambda j: F.pmod(F.xxhash64("connector_id", j, F.lit(seed)), F.lit(n_components)))).alias("position", "component_id")).dropDuplicates(["connector_id", "component_id"])
    sizes = drawn.groupBy("connector_id").agg(F.count("*").cast("int").alias("n_members"))
    components = nodes.select("component_id", F.concat(F.lit("component "), F.col("component_id").cast("string")).alias("name"), F.expr(f"component_id div {SET}").alias("category"), "level", "parent_id")
    return Repository(components, items, sizes.select("connector_id", "n_members", F.lit(1.0).alias("rating"), F.col("connector_id").alias("ordinal")), drawn.select("connector_id", "component_id", (F.col("position") + 1).alias("position")))
