"""Path selection as a table function, for SQL over paths as arrays."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


class PathSelect:
    """Rows (start_at, end_at): places of a path where a pattern of places begins and ends, other places between allowed.

    For each start the greedy match is taken for the middle places, and every end after it.
    """

    def eval(self, path: list[str], pattern: str):
        wanted = pattern.split(">")
        for start, place in enumerate(path or []):
            if place != wanted[0]:
                continue
            at, middle = start, wanted[1:-1]
            for w in middle:
                at = next((k for k in range(at + 1, len(path)) if path[k] == w), None)
                if at is None:
                    break
            if at is None:
                continue
            if len(wanted) == 1:
                yield start, start
            else:
                for end in range(at + 1, len(path)):
                    if path[end] == wanted[-1]:
                        yield start, end


def register(spark: SparkSession) -> None:
    spark.udtf.register("path_select", udtf(PathSelect, returnType="start_at: int, end_at: int"))
