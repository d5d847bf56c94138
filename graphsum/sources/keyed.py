"""Tables under a key that change a little at a time: a base that is not rewritten, and the rows that differ from it.

The base has one copy for each column that rows are looked up by, dealt to partitions by that column, so a lookup of few values reads few
partitions. Changed rows override the base by key; while they are few the driver holds them. When they outgrow ``COMPACT`` of the base,
base and changes are written anew.
"""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsum.sources.scratch import SMALL, Scratch, local_rows

#: Rows of a partition of the base, about.
PART_ROWS = 100_000
#: Share of the base's rows that may be overridden by a written table before the base is written anew.
COMPACT = 0.1
#: Lookups of so many values at most are a filter that the scan sees; others are a join.
IN_LIST = 1_000
PART = "_part"


class KeyedTable:
    """Rows with unique ``key`` columns (long), to be looked up by the columns of ``by`` (long)."""

    def __init__(self, scratch: Scratch, rows: DataFrame, key: list[str], by: list[str], name: str = "keyed"):
        self.scratch, self.key, self.by, self.name = scratch, key, by, name
        self.columns = rows.columns
        first = scratch.save(rows, name) if getattr(rows, "_scratch_path", None) is None else rows
        self.rows = first.count()
        self.parts = max(1, -(-self.rows // PART_ROWS)) | 1
        self.copies = {c: self._copy(first, c) for c in by}
        self.changed: DataFrame | None = None

    def _copy(self, rows: DataFrame, column: str) -> DataFrame:
        dealt = rows.withColumn(PART, F.pmod(F.col(column), F.lit(self.parts)).cast("int"))
        return self.scratch.save(dealt.repartition(self.parts, PART).sortWithinPartitions(PART, column), f"{self.name}_{column}", [PART])

    def _with(self, changed: DataFrame | None) -> KeyedTable:
        other = object.__new__(KeyedTable)
        other.__dict__ |= self.__dict__ | {"changed": changed}
        return other

    def _read(self, column: str, values: DataFrame, keys: DataFrame | None = None) -> DataFrame:
        """Rows whose ``column`` is among ``values``; with ``keys`` only those with these keys."""
        wanted, on = (values, [column]) if keys is None else (keys.select(*self.key), self.key)
        base, held = self.copies[column], local_rows(values)
        few = held is not None and held.num_rows <= IN_LIST
        if held is not None:
            found = [v for v in held.column(column).to_pylist() if v is not None]
            parts = sorted({v % self.parts for v in found})
            if 2 * len(parts) <= self.parts:
                base = base.where(F.col(PART).isin(parts))
            if few:
                base = base.where(F.expr(f"{column} in ({', '.join(map(str, found))})" if found else "false"))
        out = base.select(*self.columns)
        if not few or keys is not None:
            out = out.join(wanted, on, "left_semi").select(*self.columns)
        changed, mine = self.changed, None if self.changed is None else local_rows(self.changed)
        if mine is not None and held is not None and column in self.key:
            # Only changes of rows that are asked for matter.
            mine = mine.filter(pc.is_in(mine.column(column), value_set=held.column(column).combine_chunks()))
            changed = self.scratch.here(mine) if mine.num_rows else None
        if changed is None:
            return out
        fresh = changed.where("not gone").select(*self.columns).join(wanted, on, "left_semi").select(*self.columns)
        return out.join(changed.select(*self.key), self.key, "left_anti").select(*self.columns).unionByName(fresh)

    def at(self, column: str, values: DataFrame) -> DataFrame:
        """The rows whose ``column`` is among ``values`` (a pinned frame of that one column)."""
        return self._read(column, values)

    def at_keys(self, keys: DataFrame) -> DataFrame:
        """The rows with the keys of a pinned frame."""
        return self._read(self.by[0], self.scratch.distinct(keys, self.by[0]), keys)

    def change(self, rows: DataFrame) -> KeyedTable:
        """The table in which ``rows`` (all columns, and ``gone`` for deleted ones) hold under their keys."""
        order = [*self.columns, "gone"]
        rows = rows if local_rows(rows) is not None else self.scratch.pin(rows.select(*order), f"{self.name}_changes")
        mine, old = local_rows(rows), None if self.changed is None else local_rows(self.changed)
        if self.changed is None:
            now = rows if mine is None else self.scratch.here(mine.select(order))
        elif mine is not None and old is not None:
            fresh = set(zip(*(mine.column(k).to_pylist() for k in self.key), strict=True))
            keep = [t not in fresh for t in zip(*(old.column(k).to_pylist() for k in self.key), strict=True)]
            now = self.scratch.here(pa.concat_tables([old.filter(pa.array(keep, pa.bool_())), mine.select(order)]).combine_chunks())
        else:
            now = self.scratch.save(self.changed.join(rows.select(*self.key), self.key, "left_anti").select(*order).unionByName(rows.select(*order)), f"{self.name}_changes")
        if self.scratch.count(now) <= SMALL:
            return self._with(now)
        now = self.scratch.save(now, f"{self.name}_changes") if local_rows(now) is not None else now
        out = self._with(now)
        return out.compacted() if now.count() > COMPACT * self.rows else out

    def add(self, delta: DataFrame, value: str) -> tuple[KeyedTable, DataFrame]:
        """The table with ``d`` of ``delta`` (key columns, d) added to the column ``value``; rows that come to 0 go, missing ones count as 0. Also the rows that changed, with ``was``."""
        pin = self.scratch.pin
        delta = pin(delta.groupBy(*self.key).agg(F.sum("d").alias("d")).where("d <> 0"), "delta")
        was = F.coalesce(value, F.lit(0).cast("long"))
        rows = delta.join(pin(self.at_keys(delta), "known"), self.key, "left").select(*self.key, was.alias("was"), (was + F.col("d")).alias(value))
        rows = pin(rows.withColumn("gone", F.col(value) == 0), "added")
        return self.change(rows), rows

    def frame(self) -> DataFrame:
        """All rows."""
        base = self.copies[self.by[0]].select(*self.columns)
        if self.changed is None:
            return base
        return base.join(self.changed.select(*self.key), self.key, "left_anti").select(*self.columns).unionByName(self.changed.where("not gone").select(*self.columns))

    def compacted(self) -> KeyedTable:
        """The same rows without changes beside them; the former tables stay for those who read them."""
        return self if self.changed is None else KeyedTable(self.scratch, self.frame(), self.key, self.by, self.name)
