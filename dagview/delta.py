"""Relations kept as a written base and small changes beside it, merged when read, written anew only now and then."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dagview.session import forget, settle, size_of, small

#: Changes are merged into a new base when they are more than this part of it, and more than LEAST rows.
PART, LEAST = 8, 20_000


@dataclass(frozen=True)
class Kept:
    """A relation: base without the keys in gone, and the rows of added. A change costs its own size, not the base's."""

    base: DataFrame
    keys: tuple[str, ...]
    n_base: int
    added: DataFrame | None = None
    gone: DataFrame | None = None
    n_added: int = 0
    n_gone: int = 0

    @classmethod
    def of(cls, df: DataFrame, *keys: str, clustered: str | None = None) -> Kept:
        """clustered: write the base sorted by that column, so that scans for a few of its values skip most of it."""
        if clustered:
            df = settle(df.repartitionByRange(clustered).sortWithinPartitions(clustered), "base")
        return cls(df, keys, df.count())

    def now(self) -> DataFrame:
        out = self.base if self.gone is None else self.base.join(self.gone, [*self.keys], "left_anti").select(*self.base.columns)
        return out if self.added is None else out.unionByName(self.added)

    def change(self, add: DataFrame | None = None, drop: DataFrame | None = None) -> Kept:
        """drop: rows whose keys leave; add: rows whose keys aren't there (after drop)."""
        added, gone = self.added, self.gone
        if drop is not None:
            drop = drop.select(*self.keys)
            gone = small((drop if gone is None else gone.unionByName(drop)).distinct(), "gone")
            if added is not None:
                added = small(added.join(drop, [*self.keys], "left_anti").select(*self.base.columns), "added")
        if add is not None:
            add = add.select(*self.base.columns)
            added = small(add if added is None else added.unionByName(add), "added")
        n_added, n_gone = (0 if x is None else size_of(x) for x in (added, gone))
        return replace(self, added=added, gone=gone, n_added=n_added, n_gone=n_gone)

    @property
    def stale(self) -> bool:
        return self.n_added + self.n_gone > max(LEAST, self.n_base // PART)

    def compacted(self, clustered: str | None = None) -> Kept:
        """The same relation with a base of its own; readers of the old one keep it."""
        out = self.now()
        if clustered:
            out = out.repartitionByRange(clustered).sortWithinPartitions(clustered)
        out = settle(out, "base")
        return Kept(out, self.keys, out.count())

    def tables(self) -> list[DataFrame | None]:
        return [self.base, self.added, self.gone]

    def release(self) -> None:
        forget(*self.tables())


def count_changes(kept: dict[str, Kept]) -> DataFrame:
    """One row a relation: its base, and what has been added and has gone since."""
    spark = next(iter(kept.values())).base.sparkSession
    return spark.createDataFrame([(n, k.n_base, k.n_added, k.n_gone) for n, k in kept.items()], "relation string, base_rows long, added long, gone long").orderBy(F.col("relation"))
