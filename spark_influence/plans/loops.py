"""The two loop patterns: a frontier that shrinks away, and sweeps over everything until nothing changes."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame

from ..sources.storage import materialise, shared_dir

#: Frontiers that are merged to one folder, so that a late round opens few files; a row is written anew once.
FOLDERS = 8


def frontier(init: DataFrame, step: Callable[[DataFrame, DataFrame, int], DataFrame], keys: list[str], max_rounds: int | None = None, log: list[dict] | None = None) -> DataFrame:
    """Grow a visited set from ``init``; ``step(frontier, visited, round)`` yields candidates, of which the unseen are the next frontier.

    Rows of candidates and ``init`` have the same columns; ``keys`` identify a visit. Each frontier is a folder of files
    in the shared folder and what has been visited is their union, so plans stay small and a lost executor costs one
    round at most. Ends when a frontier is empty.
    """
    spark = init.sparkSession
    base = f"{shared_dir(spark)}/frontier-{uuid.uuid4().hex}"
    merged, paths = [], [f"{base}/0"]
    init.write.parquet(paths[0])
    read = spark.read.schema(init.schema)
    rounds = 0
    while max_rounds is None or rounds < max_rounds:
        rounds += 1
        front, visited = read.parquet(paths[-1]), read.parquet(*merged, *paths)
        found = step(front, visited, rounds).dropDuplicates(keys).join(visited.select(*keys), keys, "left_anti").select(*init.columns)
        found.write.parquet(f"{base}/{rounds}")
        n = read.parquet(f"{base}/{rounds}").count()  # from the files' footers
        if log is not None:
            log.append({"round": rounds, "frontier": n})
        if n == 0:
            break
        paths.append(f"{base}/{rounds}")
        if len(paths) > FOLDERS:
            merged.append(f"{base}/before-{rounds}")
            read.parquet(*paths[:-1]).repartition(*keys).write.parquet(merged[-1])
            paths = paths[-1:]
    return read.parquet(*merged, *paths)


def sweep(init: DataFrame, step: Callable[[DataFrame, int], DataFrame], changed: Callable[[DataFrame], DataFrame], max_rounds: int, log: list[dict] | None = None) -> DataFrame:
    """Replace the whole state round by round until ``changed(state)`` has no rows."""
    state = materialise(init, "sweep")
    for r in range(1, max_rounds + 1):
        state = materialise(step(state, r), "sweep")
        n = changed(state).limit(1).count()
        if log is not None:
            log.append({"round": r, "changed": n})
        if n == 0:
            break
    return state
