"""Which cell owns a factor row: greedy by volume, equal runs, smallest or hashed toucher."""

from __future__ import annotations

import heapq
from collections import deque

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

OWNERS = "mode int, idx long, chunk int, owner int"


def greedy_owners(rows: dict[int, list[int]], cells: list[int]) -> dict[int, int]:
    """Owner of each row of one chunk, from the cells that touch it.

    Rows of one cell go there.  Then the cell of least volume claims rows until
    level with the next one, its own rows first; if all are level it claims one
    share of what is left.  Claiming costs the connectivity, less one for an own
    row; at least one row is claimed a turn; ties go to the lowest cell and row.
    """
    owner = {r: c[0] for r, c in rows.items() if len(c) == 1}
    left = {r: set(c) for r, c in sorted(rows.items()) if len(c) > 1}
    for r in [r for r, c in rows.items() if not c]:
        owner[r] = cells[r % len(cells)]
    local: dict[int, deque[int]] = {c: deque() for c in cells}
    for r, held in left.items():
        for c in held:
            if c in local:
                local[c].append(r)
    queue = [(0, c) for c in sorted(cells)]  # each cell once, the least volume first
    most = 0
    while left:
        volume, cell = heapq.heappop(queue)
        level = not queue or most == volume
        goal = None if level else queue[0][0]
        share = -(-len(left) // len(cells)) if level else len(left)
        for _ in range(share):
            own = local[cell]
            while own and own[0] not in left:
                own.popleft()
            row = own[0] if own else next(iter(left))
            volume += len(left[row]) - (cell in left[row])
            owner[row] = cell
            del left[row]
            if not left or (goal is not None and volume >= goal):
                break
        heapq.heappush(queue, (volume, cell))
        most = max(most, volume)
    return owner


def assign_rows_greedy(needs: DataFrame, layers: dict[tuple[int, int], list[int]], salt: int = 1) -> DataFrame:
    """``needs(mode, idx, cell, chunk)``, cell null where none touches a row; ``layers`` has the cells of each (mode, chunk), which are independent.

    Only rows that several cells touch take turns; the others are assigned as columns.  ``salt`` parts a
    chunk into hashed sub-chunks, each balanced by itself, so that no group outgrows a task.
    """

    def one(part: pa.Table) -> pa.Table:
        mode, chunk = part.column("mode")[0].as_py(), part.column("chunk")[0].as_py()
        cells, touched = np.array(layers[mode, chunk]), part.column("cells").combine_chunks()
        idx, many = part.column("idx").to_numpy(), np.asarray(touched.value_lengths())
        owner = cells[idx % len(cells)]
        begin = np.concatenate(([0], np.cumsum(many)))[:-1]
        owner[many == 1] = touched.flatten().to_numpy()[begin[many == 1]]
        shared = np.flatnonzero(many > 1)
        if len(shared):
            found = greedy_owners(dict(zip(idx[shared].tolist(), touched.take(pa.array(shared)).to_pylist(), strict=True)), cells.tolist())
            owner[shared] = [found[r] for r in idx[shared].tolist()]
        return pa.table({"mode": pa.array(np.full(len(idx), mode), pa.int32()), "idx": idx, "chunk": pa.array(np.full(len(idx), chunk), pa.int32()), "owner": pa.array(owner, pa.int32())})

    rows = needs.groupBy("mode", "chunk", "idx").agg(F.sort_array(F.collect_list(F.col("cell").cast("int"))).alias("cells"))
    return rows.groupBy("mode", "chunk", F.pmod(F.xxhash64("idx"), F.lit(salt)).cast("int").alias("salt")).applyInArrow(one, OWNERS)


def assign_rows_min(needs: DataFrame) -> DataFrame:
    return needs.groupBy("mode", "idx", "chunk").agg(F.min("cell").cast("int").alias("owner")).select("mode", "idx", "chunk", "owner")


def assign_rows_hash(needs: DataFrame, seed: int = 7) -> DataFrame:
    pick = F.min_by("cell", F.md5(F.concat_ws(":", F.lit(seed), "mode", "idx", "cell"))).cast("int")
    return needs.groupBy("mode", "idx", "chunk").agg(pick.alias("owner")).select("mode", "idx", "chunk", "owner")


def assign_rows_block(rows: DataFrame) -> DataFrame:
    """``rows(mode, idx, pos, chunk, layer)``: a chunk's rows dealt in equal runs to its layer."""
    place = F.row_number().over(Window.partitionBy("mode", "chunk").orderBy("pos")) - 1
    many = F.count(F.lit(1)).over(Window.partitionBy("mode", "chunk"))
    at = F.floor(place * F.size("layer") / many).cast("int")
    return rows.withColumn("owner", F.element_at("layer", at + 1)).select("mode", "idx", "chunk", "owner")
