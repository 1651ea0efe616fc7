"""The joins in SQL: inlined predicate functions and table functions on a session."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from ..sources.markup import parse


def register(spark: SparkSession, nodes: DataFrame | None = None) -> None:
    """Functions is_descendant and is_child (SQL, inlined by the optimiser), html_nodes and stack_join (table functions)."""
    args = "a_s BIGINT, a_e BIGINT, d_s BIGINT, d_e BIGINT"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION is_descendant({args}) RETURNS BOOLEAN RETURN a_s < d_s AND d_e < a_e")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION is_child({args}, a_level INT, d_level INT) RETURNS BOOLEAN RETURN a_s < d_s AND d_e < a_e AND d_level = a_level + 1")
    spark.udtf.register("html_nodes", HtmlNodes)
    spark.udtf.register("stack_join", StackJoin)
    if nodes is not None:
        nodes.createOrReplaceTempView("nodes")


@udtf(returnType="s bigint, e bigint, level int, tag string")
class HtmlNodes:
    def eval(self, html: str) -> Iterator[tuple]:
        for s, e, level, _, tag, *_rest in parse(html or ""):
            yield s, e, level, tag


@udtf(returnType="doc bigint, a_s bigint, d_s bigint")
class StackJoin:
    """Rows (doc, s, e, level, role) partitioned by doc and ordered by (s, role); role 1 is the ancestor list."""

    def __init__(self):
        self.open: list[tuple[int, int]] = []

    def eval(self, row) -> Iterator[tuple]:
        while self.open and self.open[-1][1] < row["s"]:
            self.open.pop()
        if row["role"] == 1:
            self.open.append((row["s"], row["e"]))
        else:
            for s, _ in self.open:
                yield row["doc"], s, row["s"]
