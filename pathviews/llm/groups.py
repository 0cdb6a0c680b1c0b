"""Groups of rows that share a key, of any size: whole in one task, or block by block in many."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of a large group that go together; a task compares two such blocks.
BLOCK = 16_384


def sorted_groups(batches, width: int, by: int, most: int | None):
    """Cuts a stream of rows that is sorted by its first ``by`` columns where these change.

    Yields (rows, None) for whole groups, and (rows, members before) for pieces of a group of more than
    ``most`` rows, which is never held as a whole.
    """
    held, passed = np.zeros((0, width), dtype=np.int64), 0  # members of the last group that have gone on already
    for batch in batches:
        fresh = np.stack([batch.column(i).to_numpy() for i in range(width)], axis=1)
        if not len(fresh):
            continue
        if passed:
            same = (fresh[:, :by] == held[0, :by]).all(axis=1)
            n = int(same.argmin()) if not same.all() else len(fresh)
            if n:
                yield fresh[:n], passed
            passed += n
            if n == len(fresh):
                continue
            fresh, held, passed = fresh[n:], held[:0], 0
        held = np.concatenate([held, fresh])
        last = (held[:, :by] == held[-1, :by]).all(axis=1)
        whole, held = held[: int(last.argmax())], held[int(last.argmax()) :]
        if len(whole):
            yield whole, None
        if most is not None and len(held) > most:
            yield held, 0
            passed, held = len(held), held[:1]
    if len(held) and not passed:
        yield held, None


def in_pairs_of_blocks(rows: DataFrame) -> DataFrame:
    """Rows (key, block, ...) of large groups, each dealt to every pair of blocks that its own is in, as ``part``."""
    last = rows.groupBy("key").agg(F.max("block").alias("last"))
    pairs = rows.join(last, "key").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("last"))))
    return pairs.withColumn("part", F.least("block", "other") * F.lit(1 << 31) + F.greatest("block", "other")).drop("last", "other")
