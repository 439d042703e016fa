"""Functions for SQL: parts of a node id, and the flows of a path as a table."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="step int, src string, dst string")
class WalkPath:
    """The flows of a path of nodes, in order."""

    def eval(self, path: list[str]):
        for k, (a, b) in enumerate(zip(path or [], (path or [])[1:], strict=False)):
            yield k + 1, a, b


def register(spark: SparkSession) -> None:
    """``walk_path(array)`` as a table function, and the parts of a node id as SQL functions, which Catalyst inlines."""
    spark.udtf.register("walk_path", WalkPath)
    for name, group in (("node_kind", 1), ("node_name", 2), ("node_column", 3), ("node_partition", 4)):
        spark.sql(f"create or replace temporary function {name}(id string) returns string return nullif(regexp_extract(id, '^([^:]+):([^#@]*)(?:#([^@]*))?(?:@(.*))?$', {group}), '')")
