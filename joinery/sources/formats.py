"""Repositories in files: XML and JSON definitions, CSV, ORC, Parquet; bucketed tables; the generator as a data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

DEFINITION = "component_id long, name string, relation array<struct<_direction: string, _name: string, attribute: array<string>>>"


def from_xml(definitions: DataFrame, column: str = "xml") -> DataFrame:
    """(component_id, name, interface) from XML texts like <component><component_id/><name/><relation direction= name=><attribute/></relation></component>."""
    parsed = definitions.select(F.from_xml(F.col(column), F.lit(DEFINITION)).alias("d")).select("d.*")
    each = F.transform("relation", lambda r: F.transform(F.coalesce(r["attribute"], F.array(F.lit(None).cast("string"))), lambda a: F.struct(r["_direction"].alias("direction"), r["_name"].alias("relation"), a.alias("attribute"))))
    return parsed.select("component_id", "name", F.flatten(each).alias("interface"))


def to_json(items: DataFrame) -> DataFrame:
    """(component_id, json): interfaces as JSON arrays."""
    return items.groupBy("component_id").agg(F.to_json(F.sort_array(F.collect_set(F.struct("direction", "relation", "attribute")))).alias("json"))


def from_json(rows: DataFrame) -> DataFrame:
    parsed = rows.select("component_id", F.explode(F.from_json("json", "array<struct<direction: string, relation: string, attribute: string>>")).alias("i"))
    return parsed.select("component_id", "i.direction", "i.relation", "i.attribute")


def write(df: DataFrame, path: str, kind: str = "parquet", by: list[str] | None = None) -> None:
    """parquet, orc, json or csv, partitioned by columns if any."""
    writer = df.write.mode("overwrite").format(kind)
    if kind == "csv":
        writer = writer.option("header", True)
    (writer.partitionBy(*by) if by else writer).save(path)


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None) -> DataFrame:
    reader = spark.read.format(kind)
    if kind == "csv":
        reader = reader.option("header", True)
    return (reader.schema(schema) if schema else reader).load(path)


def bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A table whose joins and aggregations by key need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


class MembersSource(DataSource):
    """spark.read.format("joinery_members").options(connectors=, components=, complexity=, seed=): generated members."""

    @classmethod
    def name(cls) -> str:
        return "joinery_members"

    def schema(self) -> str:
        return "connector_id long, component_id long, position int"

    def reader(self, schema) -> DataSourceReader:
        return MembersReader({k.lower(): int(v) for k, v in self.options.items()})


class MembersReader(DataSourceReader):
    def __init__(self, options: dict[str, int]) -> None:
        self.n, self.c = options.get("connectors", 1000), options.get("components", 300)
        self.x, self.seed, self.parts = options.get("complexity", 5), options.get("seed", 1), options.get("partitions", 4)

    def partitions(self):
        step = -(-self.n // self.parts)
        return [InputPartition((low, min(low + step, self.n))) for low in range(0, self.n, step)]

    def read(self, partition):
        low, high = partition.value
        for g in range(low, high):
            seen: list[int] = []
            state = (g * 6364136223846793005 + self.seed * 1442695040888963407) % (1 << 64)
            while len(seen) < min(2 + g % max(1, self.x - 1), self.c):
                state = (state * 6364136223846793005 + 1442695040888963407) % (1 << 64)
                m = (state >> 33) % self.c
                if m not in seen:
                    seen.append(m)
                    yield g, m, len(seen)
