"""Groups of a sorted partition as a stream: many small lists share a task's batches, one long list is cut by shards."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def groups(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Runs of equal keys of sorted batches; a run may span batches."""
    held: list[pa.Table] = []
    for b in batches:
        if not b.num_rows:
            continue
        t = pa.Table.from_batches([b])
        if held:
            last = held[-1].slice(held[-1].num_rows - 1, 1)
            if any(last.column(k)[0] != t.column(k)[0] for k in keys):
                yield pa.concat_tables(held)
                held = []
        new = np.zeros(t.num_rows - 1, bool)
        for k in keys:
            c = t.column(k).combine_chunks()
            new |= pc.not_equal(c[1:], c[:-1]).to_numpy(zero_copy_only=False)
        cuts = [0, *(np.flatnonzero(new) + 1).tolist(), t.num_rows]
        for a, z in zip(cuts[:-2], cuts[1:-1]):
            yield pa.concat_tables([*held, t.slice(a, z - a)])
            held = []
        held.append(t.slice(cuts[-2]))
    if held:
        yield pa.concat_tables(held)


def whole_shards(work: Callable[[pa.Table], pa.RecordBatch], at_once: int):
    """work() over whole shards of sorted (list_id, shard) rows, at_once rows or more together."""

    def run(batches):
        held = None
        for b in batches:
            t = pa.Table.from_batches([b])
            held = t if held is None else pa.concat_tables([held, t])
            if held.num_rows < at_once:
                continue
            last = held.slice(held.num_rows - 1)
            same = (held.column("shard").to_numpy() == last.column("shard")[0].as_py()) & np.asarray(pc.equal(held.column("list_id"), last.column("list_id")[0]))
            cut = int(np.flatnonzero(~same)[-1]) + 1 if not same.all() else 0
            if cut:
                yield work(held.slice(0, cut))
                held = held.slice(cut)
        if held is not None and held.num_rows:
            yield work(held)

    return run


def map_groups(df: DataFrame, keys: list[str], order: str, fn: Callable[[pa.Table], pa.Table], schema: str, rows: int = 4000) -> DataFrame:
    """fn over each group of keys, rows in order; what it returns leaves in batches of about `rows`.

    Unlike a grouped apply, a group costs no round trip to Python of its own.
    """

    def run(batches):
        out, n = [], 0
        for g in groups(batches, keys):
            t = fn(g.combine_chunks())
            out.append(t)
            n += t.num_rows
            if n >= rows:
                yield from pa.concat_tables(out).combine_chunks().to_batches()
                out, n = [], 0
        if out:
            yield from pa.concat_tables(out).combine_chunks().to_batches()

    # The number is given: groups are costly for their bytes, and adaptive plans would put the partitions of small tables together.
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return df.repartition(n, *[F.col(k) for k in keys]).sortWithinPartitions(*keys, order).mapInArrow(run, schema)
