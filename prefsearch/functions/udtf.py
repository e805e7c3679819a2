"""Table functions for SQL users: peel_levels and greedy_pick, one bounded group per partition."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf
from pyspark.sql.types import Row


@udtf(returnType="context string, keyword string, level int")
class PeelLevels:
    """SELECT * FROM peel_levels(TABLE(edges) PARTITION BY context); edges: context, better, worse."""

    def __init__(self):
        self.edges, self.context = [], None

    def eval(self, row: Row):
        self.context = row["context"]
        self.edges.append((frozenset([row["better"]]), frozenset([row["worse"]])))

    def terminate(self):
        from prefsearch.operators.preferences import levels

        for choice, level in sorted(levels(self.edges).items(), key=lambda x: (x[1], sorted(x[0]))):
            yield self.context, next(iter(choice)), level


@udtf(returnType="query_id string, rank int, answer_id string")
class GreedyPick:
    """SELECT * FROM greedy_pick(TABLE(pool) PARTITION BY query_id); pool: query_id, answer_id,
    size, tids, k. The k most diverse of a bounded pool."""

    def __init__(self):
        self.rows, self.query, self.k = [], None, 0

    def eval(self, row: Row):
        self.query, self.k = row["query_id"], row["k"]
        self.rows.append((1, None, row["answer_id"], row["size"], row["tids"]))

    def terminate(self):
        from prefsearch.operators.topk import Pool, greedy_dispersal

        for rank, (answer, _, _) in enumerate(greedy_dispersal(Pool(self.rows), [self.k, 0], coverage=False), 1):
            yield self.query, rank, answer


def register(spark: SparkSession) -> None:
    spark.udtf.register("peel_levels", PeelLevels)
    spark.udtf.register("greedy_pick", GreedyPick)
