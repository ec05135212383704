"""Supersteps without Spark jobs: while facts and messages are few, frames are Arrow tables and are joined in the driver."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .catalog import FactAccess, column
from .lang import Atom, Var

#: Facts of all stored predicates together up to which they are taken to the driver once.
NEAR_FACTS = 4_000_000
#: Rows of one join, of one inbox and of one ledger entry up to which they stay here.
NEAR_ROWS = 2_000_000
#: Rows up to which one thread is faster than several.
FEW_ROWS = 20_000
#: Types whose equality Arrow and Spark see alike.
PLAIN = (T.LongType, T.IntegerType, T.ShortType, T.ByteType, T.StringType, T.DateType, T.BooleanType)

Frame = DataFrame | pa.Table


def as_frame(spark: SparkSession, frame: Frame) -> DataFrame:
    return spark.createDataFrame(frame.combine_chunks()) if isinstance(frame, pa.Table) else frame


def distinct(table: pa.Table) -> pa.Table:
    return table.group_by(table.column_names, use_threads=table.num_rows > FEW_ROWS).aggregate([])


def crossed(a: pa.Table, b: pa.Table) -> pa.Table | None:
    if a.num_rows * b.num_rows > NEAR_ROWS:
        return None
    left, right = np.repeat(np.arange(a.num_rows), b.num_rows), np.tile(np.arange(b.num_rows), a.num_rows)
    return pa.table([*a.take(pa.array(left)).columns, *b.take(pa.array(right)).columns], names=[*a.column_names, *b.column_names])


def joined(large: pa.Table, small: pa.Table, on: list[str]) -> pa.Table | None:
    """Rows that agree in `on`; None, before they are made, if they are too many."""
    if large.num_rows < small.num_rows:
        large, small = small, large
    if large.num_rows * small.num_rows > NEAR_ROWS:
        large = large.join(small.select(on), on, join_type="left semi", use_threads=large.num_rows > FEW_ROWS)
        if large.num_rows * small.num_rows > NEAR_ROWS:
            counts = [t.group_by(on).aggregate([([], "count_all")]) for t in (large, small)]
            both = counts[0].rename_columns([*on, "n"]).join(counts[1].rename_columns([*on, "m"]), on, join_type="inner")
            if (pc.sum(pc.multiply(both["n"], both["m"])).as_py() or 0) > NEAR_ROWS:
                return None
    return large.join(small, on, join_type="inner", use_threads=large.num_rows > FEW_ROWS)


class Index:
    """A table by one whole-number column, for lookups of a few values: its rows in order, and those that were added since."""

    def __init__(self, on: str) -> None:
        self.on, self.sorted, self.keys = on, None, np.empty(0, np.int64)

    def met(self, table: pa.Table, few: pa.Table) -> pa.Table | None:
        """Rows of the table, which only grows at its end, joined with few others; None if they are too many."""
        held = len(self.keys)
        if self.sorted is None or table.num_rows - held > max(10_000, held // 10):
            whole = table.combine_chunks()
            order = np.argsort(whole[self.on].to_numpy(), kind="stable")
            self.sorted = whole.take(pa.array(order))
            self.keys = held_keys = self.sorted[self.on].to_numpy()
            held = len(held_keys)
        wanted = few[self.on].to_numpy()
        first, last = np.searchsorted(self.keys, wanted, "left"), np.searchsorted(self.keys, wanted, "right")
        counts = last - first
        if counts.sum() > NEAR_ROWS:
            return None
        at = np.repeat(first - np.concatenate(([0], np.cumsum(counts)[:-1])), counts) + np.arange(counts.sum()) if len(counts) else np.empty(0, np.int64)
        own = few.take(pa.array(np.repeat(np.arange(len(wanted)), counts)))
        rows = self.sorted.take(pa.array(at))
        names = [*rows.column_names, *(c for c in own.column_names if c != self.on)]
        out = pa.table([*rows.columns, *(own[c] for c in own.column_names if c != self.on)], names=names)
        if table.num_rows == held:
            return out
        late = joined(table.slice(held), few, [self.on])
        return None if late is None else pa.concat_tables([out, late.select(names)])


def indexed(index: dict, key: object, table: pa.Table, few: pa.Table, on: list[str]) -> pa.Table | None:
    """joined(), through an index kept under the key where one column of whole numbers is looked up for few rows of a large table."""
    if len(on) == 1 and table.num_rows > 20_000 and few.num_rows * 20 < table.num_rows and pa.types.is_int64(table[on[0]].type) and pa.types.is_int64(few[on[0]].type) and not few[on[0]].null_count and not table[on[0]].null_count:
        return index.setdefault((key, on[0]), Index(on[0])).met(table, few)
    return joined(table, few, on)


def as_literal(table: pa.Table, atom: Atom) -> pa.Table:
    """Rows (a0, a1, ...) as a column per variable of the atom; repeated variables filter."""
    first: dict[Var, int] = {}
    for i, t in enumerate(atom.terms):
        if t in first:
            table = table.filter(pc.equal(table[f"a{first[t]}"], table[f"a{i}"]))
        else:
            first[t] = i
    return table.select([f"a{i}" for i in first.values()]).rename_columns([column(v) for v in first])


class NearFacts:
    """Stored facts as Arrow tables, if all that the rules name are few; the catalog keeps them for whoever asks next."""

    def __init__(self, access: FactAccess, preds: tuple[str, ...]) -> None:
        self.access, self.preds = access, preds
        self.tables: dict[str, pa.Table] | None = None
        self.index: dict = {}

    def load(self) -> bool:
        """Whether the facts are here; they are counted (where the store has them cached) before any of them comes."""
        if self.tables is None:
            self.tables = {}
            catalog = self.access.catalog
            facts = {p: catalog.facts(p, self.access.types[p]) for p in self.preds}
            if all(isinstance(f.dataType, PLAIN) for df in facts.values() for f in df.schema.fields):
                with catalog.near_lock:
                    if sum(catalog.counted(df) for df in facts.values()) <= NEAR_FACTS:
                        self.tables = {p: catalog.table(df) for p, df in facts.items()}
        return bool(self.tables)

    def relation(self, atom: Atom) -> pa.Table:
        return as_literal(self.tables[atom.pred], atom)

    def extend(self, frame: pa.Table, known: set[Var], atoms: tuple[Atom, ...]) -> pa.Table | None:
        """As FactAccess.extend(); None if that would be too many rows."""
        rest, known = list(atoms), set(known)
        while rest:
            atom = max(rest, key=lambda a: sum(v in known for v in a.vars))
            rest.remove(atom)
            facts, on = self.relation(atom), [column(v) for v in atom.vars if v in known]
            on = list(dict.fromkeys(on))
            if on and set(atom.vars) <= known:
                frame = frame.join(facts, on, join_type="left semi")
            else:
                frame = indexed(self.index, atom, facts, frame, on) if on else crossed(frame, facts)
            if frame is None:
                return None
            known |= set(atom.vars)
        return frame
