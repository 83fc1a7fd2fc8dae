"""A layout put in place: nonzeros move once to their cell and stay, afterwards only factor rows move.

Three tables are held, each part of them in one task's partition:

* the nonzeros by cell (for slabs one such table a mode), and the same packed in
  blocks of arrays for the fibre kernel;
* the *directory* by cell: the rows that a cell touches, with their owners;
* the *routes* by owner: the rows that an owner keeps, with the cells that need them.

A product reads the first, *folds* the cells' partial rows to their owners with
the second (one exchange of rows), and the owners *expand* solved rows with the
third (one exchange of rows).  A slab's slice lies in one cell, which owns it: no
fold.  With ``storage`` ``all`` every row is routed to every cell.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import factor_names
from ..session import hold
from .layouts import Layout

#: Nonzeros of a packed block.
BLOCK = 1 << 16


@dataclass
class Placed:
    """A layout's held tables; ``views`` is keyed by mode for slabs, by None otherwise."""

    p: int
    modes: int
    folds: bool
    views: dict[int | None, DataFrame]
    directory: DataFrame
    routes: DataFrame
    packs: dict[int | None, DataFrame] = field(default_factory=dict)

    def cells(self, mode: int) -> DataFrame:
        return self.views[mode if mode in self.views else None]

    def packed(self, mode: int) -> DataFrame:
        """(cell, part, c0 .., val): arrays of a cell's nonzeros in index order; the directory of mode n stands in part -1 - n.

        Made once from the held nonzeros without a further exchange of them.
        """
        view = mode if mode in self.views else None
        if view not in self.packs:
            names = [f"i{n}" for n in range(self.modes)]
            order = Window.partitionBy("cell").orderBy(*names)
            part = F.floor((F.row_number().over(order) - 1) / BLOCK).cast("int").alias("part")
            lists = [F.collect_list(c).alias(f"c{n}") for n, c in enumerate(names)]
            blocks = self.views[view].select("cell", part, *names, "val").groupBy("cell", "part").agg(*lists, F.collect_list("val").alias("val"))
            self.packs[view] = hold(blocks)
        return self.packs[view]

    def register(self, mode: int) -> DataFrame:
        """(cell, idx, owner) of the rows of a mode that each cell touches."""
        return self.directory.filter(F.col("mode") == mode).select("cell", "idx", "owner")

    def expand(self, factor: DataFrame, mode: int) -> DataFrame:
        """Rows for the cells that need them: (cell, idx, f0 ..); rows that carry their owner do not move before they are sent."""
        wanted = self.routes.filter(F.col("mode") == mode).select("owner", "idx", "cell")
        rows = factor.select(*[c for c in ("owner", "idx") if c in factor.columns], *factor_names(sum(c not in ("owner", "idx") for c in factor.columns)))
        if "owner" in rows.columns:
            met = wanted.join(rows.hint("shuffle_hash"), ["owner", "idx"])
        else:
            met = wanted.join(rows, "idx")
        return met.drop("owner")

    def release(self) -> None:
        for df in (*self.views.values(), *self.packs.values(), self.directory, self.routes):
            df.unpersist()


def place(layout: Layout) -> Placed:
    """Move every nonzero to its cell, every need to its cell and to its owner."""
    names, p = layout.tensor.names, layout.p
    slab = layout.kind == "slab"
    views = {n: v for n, v in layout.views.items()} if slab else {None: layout.cells}
    held = {n: hold(v.select("cell", *names, "val").repartitionById(p, F.col("cell"))) for n, v in views.items()}
    owners = layout.owners.select("mode", "idx", "owner")
    if slab and layout.storage == "all":
        needs = owners.select("mode", "idx", F.explode(F.sequence(F.lit(0), F.lit(p - 1))).alias("cell"), "owner")
    else:
        needs = layout.row_needs().join(owners, ["mode", "idx"])
    directory = hold(needs.repartitionById(p, F.col("cell")))
    routes = hold(directory.repartitionById(p, F.col("owner")))
    return Placed(p, layout.tensor.modes, not slab, held, directory, routes)
