"""SQL over a repository: views of its tables, completions as a view, the access trace as a table function."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from joinery.operators import topk


def register(spark: SparkSession, index) -> None:
    """Views components, members, penalty_lists, importance_list, closure and the function access_trace."""
    for name, df in {"components": index.repo.components, "members": index.repo.members, "penalty_lists": index.inlined, "importance_list": index.importance_list, "closure": index.closure}.items():
        df.createOrReplaceTempView(f"joinery_{name}")

    @udtf(returnType="step int, list_id int, position int, connector_id long, coordinate double, cutoff2 double")
    class AccessTrace:
        """access_trace(lists, zero, distances, k): lists as map of arrays of structs (connector, coordinate)."""

        def eval(self, lists, zero, squared, k: int):
            own = {n: [(r[0], r[1]) for r in rows] for n, rows in lists.items()}
            got = topk.replay(own, [(r[0], r[1]) for r in zero], squared.get, sorted(own), k)
            yield from got["trace"]

    spark.udtf.register("access_trace", AccessTrace)


#: Completions of the view joinery_selections (session_id, component_id) by exhaustive scoring, for SQL users.
COMPLETE = """
WITH axes AS (
  SELECT s.session_id, l.connector_id, first(l.p0) AS p0, count(*) AS n_linked, sum(l.penalty * l.penalty) AS s2,
         size(array_except(first(l.members), collect_set(l.stand_in))) AS n_foreign
  FROM (SELECT DISTINCT session_id, component_id FROM joinery_selections) s JOIN joinery_penalty_lists l USING (component_id)
  GROUP BY s.session_id, l.connector_id),
sizes AS (SELECT session_id, count(DISTINCT component_id) AS n FROM joinery_selections GROUP BY session_id)
SELECT session_id, rank, connector_id, distance FROM (
  SELECT session_id, connector_id, distance, row_number() OVER (PARTITION BY session_id ORDER BY distance, connector_id) AS rank
  FROM (SELECT session_id, connector_id, round(sqrt(p0 * p0 + s2 + n - n_linked + n_foreign), 9) AS distance FROM axes JOIN sizes USING (session_id)))
WHERE rank <= :k"""


def complete(spark: SparkSession, selections, k: int = 10):
    selections.createOrReplaceTempView("joinery_selections")
    return spark.sql(COMPLETE, args={"k": k})
